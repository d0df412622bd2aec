"""Spark-native indexing, face extraction and distance joins over planar line maps."""

import sys

from pyspark import cloudpickle

# Functions of this package travel to the workers by value, so that executors need not have it on their path.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
