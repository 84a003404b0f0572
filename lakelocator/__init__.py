"""File-locating index for Parquet lakes, built and read with PySpark."""

import sys

from pyspark import cloudpickle

# Functions of this package travel to the executors by value, so that the workers need no copy of it.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
