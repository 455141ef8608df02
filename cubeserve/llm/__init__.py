"""Operators for preparing training data; nothing else in the library imports this subpackage.

Executor functions of this subpackage travel by value, so a cluster needs no copy of it on its workers.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
