"""Top-K counts, ranks and ranked alternative answers over noisy duplicate mentions, as Spark plans."""

import sys

from pyspark import cloudpickle

# Functions that run in Python workers travel by value, so executors need no copy of this package on their path.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
