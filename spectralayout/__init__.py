"""Pivot-subspace graph layouts on Spark: traversals, subspaces, drawings and their measures."""

import sys

from pyspark import cloudpickle

# Functions sent to Python workers travel by value: a cluster's workers need no copy of the package.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
