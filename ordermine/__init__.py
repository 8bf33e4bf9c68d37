"""Spark-native mining of order-based clusters that survive noise.

Functions of this package that run in Python workers are pickled by value, so a
cluster needs only the driver to have the package on its path.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])

__version__ = "0.1.0"
