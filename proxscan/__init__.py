"""Distance-ordered retrieval on Spark: closest queries and distance scans over points, boxes and shapes.

Functions that Spark ships to executors are pickled by value, so executors need no copy of this package.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
