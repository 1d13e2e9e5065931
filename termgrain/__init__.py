"""termgrain: bilingual terminology extraction and segmentation granularity on Spark."""

from pyspark import cloudpickle as _cloudpickle

import sys as _sys

# Functions that run on executors travel by value, so the package need not be installed there.
_cloudpickle.register_pickle_by_value(_sys.modules[__name__])

__version__ = "0.1.0"
