"""Spark-native unsupervised role induction over multi-layer similarity graphs."""

import sys

from pyspark import cloudpickle

# Kernels travel to executors by value, so the package need not be installed there.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
