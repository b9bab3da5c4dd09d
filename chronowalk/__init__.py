"""Biased random walks on temporal graphs, as DataFrame, SQL and streaming operators."""

import sys

from pyspark import cloudpickle

# Python workers get functions of this package by value: executors need no copy of it.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
