"""Tables, workloads with a gold partition, planted and rule-based components, and the bracketed text format.

Functions sent to workers are pickled by value, so that executors need no copy of the repository.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
