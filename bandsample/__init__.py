"""Exact-size random sampling on Spark DataFrames and streams."""

import sys

from pyspark import cloudpickle

# Functions of this package that run on executors travel with the job by value, so
# executors need no installed copy of the package.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
