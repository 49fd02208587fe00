"""Approximate matching, record linkage and deduplication of short strings on Spark, without loss of matches."""

import sys

from pyspark import cloudpickle

# Python stages travel with the task, so executors need no installed copy of this package.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
