"""Scale-and-shift similarity search over time series, written for Spark.

Functions handed to Python workers are pickled by value, so executors need
Spark's own environment only and never import this package by path.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
