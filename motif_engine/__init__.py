"""Graphs as first-class data on Spark: patterns, an algebra over graph collections, and pattern search on large graphs."""

import sys

from pyspark import cloudpickle

# Functions of this package that run on executors travel by value: workers need not have it installed.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
