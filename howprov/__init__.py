"""Explains query answers over knowledge graphs and tables: each answer comes with an expression over the facts behind it."""

import sys as _sys

from pyspark import cloudpickle as _cloudpickle

# Functions that run on executors travel with their code: a session that is already started need not have this package on its workers' path.
_cloudpickle.register_pickle_by_value(_sys.modules[__name__])
