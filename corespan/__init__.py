"""corespan: exact graph diameter and companion operators on Spark DataFrames.

Functions that run on executors are pickled by value, so the package need not be installed
there."""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
