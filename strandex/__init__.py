"""Spark-native retrieval engine: index building, ranked search, merging, re-scoring and measures."""

import sys

from pyspark import cloudpickle

# Executors need not have this package installed: functions travel with the plan.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
