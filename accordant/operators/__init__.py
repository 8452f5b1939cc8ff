"""Consensus growth, its measures, clean-up, baselines and reports.  Functions sent to workers are pickled by value."""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
