"""Box digests of very large point, line and rectangle sets on Spark."""

import sys

from pyspark import cloudpickle

# Executors need not have this package: its functions travel with the plan.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
