"""Question-driven record matching on Spark: ask the right pairs first."""

import sys

from pyspark import cloudpickle

# workers get the kernels by value, so executors need no copy of this package on their path
cloudpickle.register_pickle_by_value(sys.modules[__name__])
