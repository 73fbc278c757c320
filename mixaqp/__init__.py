"""mixaqp: approximate grouped range aggregates from light mixture models, on Spark.

Functions handed to Python workers are pickled by value, so executors need
pyspark and numpy but no copy of this package.
"""
import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
