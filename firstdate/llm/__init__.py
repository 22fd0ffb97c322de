"""Operators of a training-data pipeline; nothing else in the library imports this subpackage.

Python kernels are shipped to the workers by value, so executors need no copy of the package.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
