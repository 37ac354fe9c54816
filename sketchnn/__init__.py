"""Nearest-neighbour search over tiny random-projection sketches, on Spark."""

import sys

from pyspark import cloudpickle

# Functions sent to executors carry this package by value, so a cluster needs no
# copy of it on the workers' import path.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
