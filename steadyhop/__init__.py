"""Linear recursive queries with a bound constant, on Spark DataFrames."""

import sys

from pyspark import cloudpickle

# functions that run on executors travel with their code, so the package need not be installed there
cloudpickle.register_pickle_by_value(sys.modules[__name__])
