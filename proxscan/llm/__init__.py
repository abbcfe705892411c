"""Operators of a training-data pipeline. Nothing outside this package imports it.

Functions that Spark ships to executors are pickled by value, so the executors need
no copy of this repository on their path.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
