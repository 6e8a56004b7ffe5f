"""Relational operators and tensor decomposition as one set of Spark plans.

Functions that run in Python workers are shipped by value, so a cluster needs
no installed copy of this package.
"""

import sys as _sys

from pyspark import cloudpickle as _cloudpickle

_cloudpickle.register_pickle_by_value(_sys.modules[__name__])
