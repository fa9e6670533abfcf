"""Methods over baskets. Its functions go to Python workers by value, since those need not have the package."""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
