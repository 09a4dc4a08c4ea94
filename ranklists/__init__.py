"""Exact top-k queries over sorted lists, as DataFrame programs."""
import sys

from pyspark import cloudpickle

# Executors need not have the package on their path: its functions travel by value.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
