"""Signed-sum sketches of points and intervals, with exact baselines, on Spark."""

import sys

from pyspark import cloudpickle

# Functions of this package travel to executors whole, so that these need no copy of it.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
