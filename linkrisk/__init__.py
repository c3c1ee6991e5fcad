"""linkrisk: evolving link graphs on Spark, from snapshots to a predictor of spam-link emitters."""

import sys

from pyspark import cloudpickle

# Executors need not have this package on their path: functions that run in Python workers travel by value.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
