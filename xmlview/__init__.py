"""Publishing relational tables as DTD-conformant XML on Spark."""

import sys

from pyspark import cloudpickle

# Functions that run inside Python workers travel by value, so that executors need no copy of the package.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
