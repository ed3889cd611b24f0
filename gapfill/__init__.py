"""Completion of under-specified path expressions over schema graphs, on Spark."""

import sys

from pyspark import cloudpickle

# Functions sent to Python workers travel whole, so executors need no copy of the package.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
