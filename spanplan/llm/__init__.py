"""Operators that prepare language-model training data. Nothing else in the library imports this package.

Functions that run in Python workers are shipped by value, so workers need no copy of this package.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
