"""closeset: proximity-bounded keyword answers on weighted graphs, on Spark."""

import sys

from pyspark import cloudpickle

# Worker processes need not have this package on their path: its functions travel by value.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
