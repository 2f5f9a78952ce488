"""Ad-hoc linear top-k over tables and streams, and training-data operators, on Spark."""

import sys

from pyspark import cloudpickle

# Python workers get this package's functions by value, so that they need no copy of it.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
