"""Joint grouping of rows and columns, and of the strings behind them, on Spark DataFrames."""

import sys

from pyspark import cloudpickle

# Executors may not have this checkout on their path: ship functions whole, not by name.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
