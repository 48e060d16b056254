"""corpuslab: corpus building and concept probing on Spark DataFrames."""

import sys

from pyspark import cloudpickle

# Functions of this package travel to the executors by value, so that a cluster whose
# workers lack the package on their path runs them all the same.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
