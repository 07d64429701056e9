"""closegroups: a Spark-native engine for closest-keyword-group queries.

The package ships its Python functions to the executors by value, so that a
session whose workers do not have the package on their path still runs it.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
