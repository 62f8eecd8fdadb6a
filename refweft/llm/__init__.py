"""Training-data operators.  Nothing else in the library imports this subpackage.

Functions that run on executors travel by value with their tasks, so executors
need no copy of this package on their path.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
