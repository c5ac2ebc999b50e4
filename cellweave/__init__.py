"""Sparse multi-way data on Spark: CP factorization and the operators around it."""

import sys

from pyspark import cloudpickle

# Functions handed to Python workers travel by value, so executors need not have this package installed.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
