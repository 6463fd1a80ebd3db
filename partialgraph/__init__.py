"""Partial-graph query engine on Spark.

Functions that run in Python workers are shipped by value, so the executors need
Spark, numpy and pyarrow but no installed copy of this package.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
