"""Frequent-sequence analytics for Spark, with operators for training-data pipelines beside it.

Functions that Spark sends to Python workers travel by value, so executors need no copy of
this package on their path.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
