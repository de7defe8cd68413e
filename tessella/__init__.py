"""Positional array aggregation on Spark.

Functions that run in Python workers travel by value, so executors need not have
the repository on their path.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
