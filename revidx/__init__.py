"""Compact inverted indexes over collections of versioned documents, built on Spark DataFrames."""

import sys

from pyspark import cloudpickle

# functions of this package go to executors by value: they need no copy of it
cloudpickle.register_pickle_by_value(sys.modules[__name__])
