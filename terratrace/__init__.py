"""terratrace: exact profile queries on gridded height maps, written for Spark."""

import sys

from pyspark import cloudpickle

# Kernels travel to the executors by value: they need no installed copy there.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
