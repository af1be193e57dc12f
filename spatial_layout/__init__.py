"""Spatially aware layout and multi-resolution reads of point tables on Spark."""

import sys

from pyspark import cloudpickle

# Functions of this package travel to the executors by value: these need no copy of the package.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
