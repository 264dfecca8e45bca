"""latticework: concept-lattice mining on Spark DataFrames."""

import sys as _sys

from pyspark import cloudpickle as _cloudpickle

# Kernels are shipped to executors by value, so they need no copy of this package.
_cloudpickle.register_pickle_by_value(_sys.modules[__name__])
