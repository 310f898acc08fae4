"""overlapkit: Spark-native discovery of overlapping value sets."""

from pyspark import cloudpickle as _cloudpickle
import sys as _sys

# Functions sent to executors travel by value, so a cluster needs no copy of this package.
_cloudpickle.register_pickle_by_value(_sys.modules[__name__])
