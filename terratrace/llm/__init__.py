"""Text-corpus operators: ten training-data operations on a documents table.

Nothing outside this subpackage imports it.  Kernels work on Arrow string
buffers in bounded blocks; corpus-wide steps are DataFrame aggregations and
joins whose hot keys are pre-aggregated or split.
"""

import terratrace
from pyspark import cloudpickle

# Kernels travel to the executors by value: they need no installed copy there.
cloudpickle.register_pickle_by_value(terratrace)
