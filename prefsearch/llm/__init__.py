"""Training-data operators. Nothing else in the library imports this subpackage.

Functions that run in Python workers are pickled by value, so that a cluster whose
workers lack this package on their path can still run them.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
