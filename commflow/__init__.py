"""Communities in networks that change over time, on Spark DataFrames."""

import sys

from pyspark import cloudpickle

# Workers get the package's functions by value, so they need no copy of it.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
