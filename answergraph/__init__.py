"""Compact answer graphs for path queries over labelled graphs, on Spark DataFrames."""

import sys

from pyspark import cloudpickle

#: Functions that run in Python workers are shipped by value: executors need the libraries but not this repository.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
