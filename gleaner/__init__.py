"""Query-driven relation extraction over very large text collections, on Spark.

Worker functions are pickled by value, so executors need no copy of this package.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
