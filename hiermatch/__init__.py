"""Approximate matching of unordered labelled trees on Spark."""

import sys

from pyspark import cloudpickle

# Functions of this package travel to the executors by value: a cluster needs no installed copy.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
