"""Search for fragments of attributed graphs, on PySpark."""

import sys

from pyspark import cloudpickle

# executors run this package's functions without having it installed
cloudpickle.register_pickle_by_value(sys.modules[__name__])
