"""Exploratory engine for many large spatio-temporal datasets, on plain DataFrames."""

from pyspark import cloudpickle as _cloudpickle
import sys as _sys

# Executors need no copy of this package on their path: what a task calls travels with it.
_cloudpickle.register_pickle_by_value(_sys.modules[__name__])

__version__ = "0.1.0"
