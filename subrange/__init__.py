"""Exact range search in ad-hoc subspaces on Spark DataFrames.

Functions that run in Python workers are pickled by value, so executors need only
the usual libraries and not this package on their path.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
