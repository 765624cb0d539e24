"""Dependency maintenance.

Functions that run on executors are pickled by value, so that a cluster does not
need this package installed.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
