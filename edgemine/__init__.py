"""Frequent labelled sub-graphs under missing edges, mined with Spark DataFrames.

Functions of this package are pickled by value, so executors need no copy of the package on their own path.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
