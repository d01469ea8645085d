"""Nonnegative factorisation of very large dyadic data on Spark.

Kernels that run in Python workers are pickled by value, so executors need no copy of the package.
"""

import sys

from pyspark import cloudpickle

__version__ = "0.2.0"

cloudpickle.register_pickle_by_value(sys.modules[__name__])
