"""Query-anchored approximate nearest-neighbour search and its surroundings on PySpark."""

import sys

from pyspark import cloudpickle

# Executors may not have this package on their path: ship its functions by value.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
