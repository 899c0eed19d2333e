"""Groupwise synopses on Spark: small per-group sets of records without shuffling the rest.

Python functions of this package travel to executors by value, so a cluster
needs no installation of it.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
