"""Spark-native publishing of sparse basket data with bounded association.

Functions of this package that run on executors are pickled by value, so that
executors need no copy of the package on their path.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
