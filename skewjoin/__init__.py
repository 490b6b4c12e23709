"""Skew-resilient hash joins on Spark DataFrames."""

import sys

from pyspark import cloudpickle

#: Python code that runs on executors travels by value, so the package need not be installed there.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
