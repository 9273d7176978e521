"""basketgrove: frequent-pattern mining and corpus preparation on Spark.

Functions that run in Python workers are pickled by value, so a cluster does
not need the package installed on its executors.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
