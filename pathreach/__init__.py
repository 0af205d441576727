"""pathreach: reachability over large collections of stored node sequences."""

import sys

from pyspark import cloudpickle

# Functions that run in Python workers are shipped by value, so executors need
# not have this package on their own path.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
