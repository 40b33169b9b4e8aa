"""Label-regex simple-path queries on large edge-labelled graphs, on Spark DataFrames."""

import sys

from pyspark import cloudpickle

# Python workers need no copy of this package on their path: functions travel by value.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
