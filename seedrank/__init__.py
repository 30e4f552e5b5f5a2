"""seedrank: seeded vertex-centrality ranking and the operators around it, Spark-first.

Functions shipped to Python workers are pickled by value, so executors need
only Spark and numpy, not this package, on their path.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
