"""Operators for large training corpora; nothing else in the package imports this one."""
from pyspark import cloudpickle as _pickle
import sys as _sys

# Worker functions travel by value, so executors need no copy of this package.
_pickle.register_pickle_by_value(_sys.modules[__name__])
