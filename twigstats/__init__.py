"""twigstats: structure-and-value synopses of tree-shaped data, built and queried with Spark DataFrames."""

import sys

from pyspark import cloudpickle

# Functions sent to executors carry their code, so the package need not be installed there.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
