"""Training-data operators: deduplication, language ID, mixing, packing, chat formatting, URL filters, vector search.

Nothing outside this subpackage imports it.  Functions that run in Python workers are pickled by value, so executors
need Spark and the public libraries only, not this package on their path.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
