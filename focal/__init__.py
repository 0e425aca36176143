"""Similarity search in metric spaces with global reference objects, on Spark."""

import sys

from pyspark import cloudpickle

# Functions sent to executors travel with their code: the package need not be installed there.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
