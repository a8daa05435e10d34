"""Support and confidence of conditional dependency rules on very large tables."""

import sys

from pyspark import cloudpickle

# Functions of Python stages travel with their code: executors need no copy of this package.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
