"""Operators of a training-data pipeline, one module each.

Nothing else in the library imports this package. Functions that run in
Python workers are pickled by value, so that executors need no copy of it.
"""

from pyspark import cloudpickle

import runcube.llm as _own

cloudpickle.register_pickle_by_value(_own)
