"""Proximity-graph analytics on Spark DataFrames.

Functions that run inside executors are pickled by value, so a cluster needs no copy of
this package on its workers beyond what the driver sends with each task.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
