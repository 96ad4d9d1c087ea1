"""Operators of a training-data pipeline; nothing outside this package imports it.

Functions that run on executors are shipped by value, so workers need no copy of the package.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
