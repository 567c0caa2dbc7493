"""Tree-pattern result-size estimation by subtree sampling, on Spark DataFrames.

Functions that run in Python workers are pickled by value, so executors need not have the package on their path."""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
