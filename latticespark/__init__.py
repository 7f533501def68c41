"""Cluster-update Monte Carlo on spin lattices and connected-component analytics, built on Spark DataFrames."""

import sys

from pyspark import cloudpickle

__version__ = "0.1.0"

# Executors need no copy of the package on their path: its functions travel by value.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
