"""Mergeable cubes, degradation control and training-data operators on Spark DataFrames."""

from pyspark import cloudpickle as _cloudpickle
import sys as _sys

# Functions that run on executors travel by value, so executors need no copy of this package.
_cloudpickle.register_pickle_by_value(_sys.modules[__name__])
