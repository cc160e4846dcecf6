"""pairsieve: a Spark-native engine that filters and ranks very large parallel corpora.

Functions of this package that run inside Python workers are pickled by value, so executors
need PySpark, NumPy and PyArrow but not this package.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
