"""Operators of a training-data pipeline over documents, conversations and benchmark items.

Nothing outside this subpackage imports it.  The functions that run on Python workers are
shipped by value, so executors need no copy of the repository.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
