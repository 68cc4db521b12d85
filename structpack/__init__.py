"""Structure-aware layout, analysis and reading of nested document collections on Spark."""

import sys

from pyspark import cloudpickle

# functions of this package travel to the executors whole, which then needn't have it installed
cloudpickle.register_pickle_by_value(sys.modules[__name__])
