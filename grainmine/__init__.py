"""Calendar-aware frequent pattern mining on Spark."""

import sys

from pyspark import cloudpickle

# kernels travel with their code, so executors need no copy of the package on their path
cloudpickle.register_pickle_by_value(sys.modules[__name__])
