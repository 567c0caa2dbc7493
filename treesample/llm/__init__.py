"""Operators for preparing training corpora.

One module for each operator; ``queries`` holds the registered queries and their SQL. Nothing else in
``treesample`` imports this subpackage. The functions that run in Python workers are pickled by value, so
executors need not have the package on their path.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
