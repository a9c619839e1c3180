"""Unsupervised segmentation of text and symbol sequences by branching entropy and two-part code length, on Spark."""

import sys

from pyspark import cloudpickle

# Executors need no installed copy: functions travel with the plan.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
