"""Spark-native similarity of linked data: networks, indexes, changes, measures."""

import sys

from pyspark import cloudpickle

# functions travel to the executors by value, so these need no copy of the package
cloudpickle.register_pickle_by_value(sys.modules[__name__])
