"""Contrast patterns of paired sequences on Spark."""

import sys

from pyspark import cloudpickle

# Functions of this package travel to the executors with the plan, so that workers need no copy of it on their path.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
