"""Training-data operators: quality, near and exact repeats, toxicity, rules, mixing,
personal data, media columns, secret scans and packing.

Nothing outside this folder imports it; ``__spark_entry__.py`` adds its queries only when
it is there.
"""
import sys

from pyspark import cloudpickle

# Executors need not have the package on their path: its functions travel by value.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
