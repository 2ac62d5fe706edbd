"""Operators for a large-scale training-data pipeline.

Each module holds one operator with a general interface plus the thin
contract query that is registered as ``opN_<name>``.  Nothing else in the
library imports this package, and this package imports nothing else of it.

Functions that run in Python workers travel by value with the job, so
executors need no installed copy of this package.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
