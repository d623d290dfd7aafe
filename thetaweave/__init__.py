"""Inequality and band joins of streams over sliding windows, on Spark DataFrames."""

import sys

from pyspark import cloudpickle

# Kernels travel to executors by value, so a cluster needs no installed copy of this package.
cloudpickle.register_pickle_by_value(sys.modules[__name__])

__version__ = "0.1.0"
