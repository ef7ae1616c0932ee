"""Counting distinct entities over data holders without pooling their records, on Spark.

Kernels that run in Python workers are shipped by value, so executors need no
copy of this package on their own path.
"""

import sys

from pyspark import cloudpickle as _cloudpickle

_cloudpickle.register_pickle_by_value(sys.modules[__name__])
