"""Spillway: large disk-to-disk sorting on Spark DataFrames.

Functions that run in Python workers are shipped by value, so executors need
no copy of this package on their import path.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
