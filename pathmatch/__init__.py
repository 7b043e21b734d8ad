"""Bounded path matching on large labelled graphs, with Spark DataFrames.

Functions that run on executors are shipped by value: a cluster needs none of these files on its workers.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
