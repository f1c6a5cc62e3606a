"""blockpar: block-transfer parallel algorithms and the operators around them, on Spark DataFrames."""

import sys

from pyspark import cloudpickle

# Functions that run in Python workers travel with the plan: no executor needs this package installed.
cloudpickle.register_pickle_by_value(sys.modules[__name__])

__version__ = "0.1.0"
