"""Bias-inspecting data preparation on Spark.  See README.md."""

import sys

from pyspark import cloudpickle

# Worker functions travel with the plan, so executors need no copy of this package.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
