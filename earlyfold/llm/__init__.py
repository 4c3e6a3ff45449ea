"""Operators of a training-data pipeline.  Nothing else in ``earlyfold`` imports this subpackage.

The functions that run in Python workers are pickled by value, so executors need no copy of the repository.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
