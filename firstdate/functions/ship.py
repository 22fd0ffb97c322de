"""Values of a checked size that every task reads, shipped once to each executor."""

from __future__ import annotations

import pickle

from pyspark import cloudpickle
from pyspark.sql import SparkSession


class Shared:
    """A broadcast value; its classes travel with it, so workers need not have this package."""

    def __init__(self, spark: SparkSession, value):
        self._bytes = spark.sparkContext.broadcast(cloudpickle.dumps(value))
        self._read = None

    def __getstate__(self):
        return self._bytes, None

    def __setstate__(self, state):
        self._bytes, self._read = state

    @property
    def value(self):
        if self._read is None:
            self._read = (pickle.loads(self._bytes.value),)
        return self._read[0]
