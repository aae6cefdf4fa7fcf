"""Transformed nearest-neighbour search on Spark.

Workers receive the package's functions by value, so a job needs no copy of
the repository on the executors' path.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
