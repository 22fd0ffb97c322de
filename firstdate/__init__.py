"""Dating of works in very large digital collections, and cleaning of such collections.

Python code is shipped to the workers by value, so executors need no copy of the package.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
