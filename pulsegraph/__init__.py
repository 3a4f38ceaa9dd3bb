"""Spark-native engine for event streams whose elements form a changing graph."""

import sys

from pyspark.cloudpickle import cloudpickle as _cloudpickle

# Functions that run on executors travel by value, so the package need not be installed there.
_cloudpickle.register_pickle_by_value(sys.modules[__name__])
