"""kindred: similarity search and training-data preparation on Spark DataFrames."""

import sys

from pyspark.cloudpickle import register_pickle_by_value

# Functions for executors travel with their code, so the package needn't be installed there.
register_pickle_by_value(sys.modules[__name__])
