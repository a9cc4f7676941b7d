"""Frequent patterns across several datasets, answered on Spark.

Functions of this package that run in Python workers are shipped by value, so executors need no copy of it.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
