"""A PySpark engine in which stored results and the programs behind them can stand in for each other."""

import sys

from pyspark import cloudpickle

# Functions of this package travel to the executors by value: they need not have it installed.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
