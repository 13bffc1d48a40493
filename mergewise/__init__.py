"""Conflict-tolerant joins and corpus operators, declared as Spark DataFrame plans."""

import sys

from pyspark import cloudpickle

# Functions handed to Python workers travel by value, so executors need no copy of this package.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
