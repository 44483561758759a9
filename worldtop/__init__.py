"""Top-k queries over uncertain data for Spark: static tables and sliding windows of streams."""

import sys

import pyspark.cloudpickle as cloudpickle

__version__ = "0.1.0"

# Executors need no copy of the package: its functions travel with the tasks.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
