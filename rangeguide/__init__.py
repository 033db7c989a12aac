"""Guided range exploration on Spark: small summaries, range answers, stops for slider handles."""

import sys

from pyspark import cloudpickle

# Functions travel to the workers by value, so executors need no copy of the package.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
