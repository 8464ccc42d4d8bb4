"""Frequent-itemset analytics on Spark DataFrames.

Functions that run on executors are pickled by value, so that a cluster whose
workers do not have this package installed can run them.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
