"""Batch one-hop Personalized PageRank on Spark DataFrames, with baselines, measures and the operators around them."""

import sys

from pyspark import cloudpickle

# Workers need not have this package on their path: its functions travel by value.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
