"""Operators of a training-data pipeline; nothing else in the package imports this subpackage."""

import sys

from pyspark import cloudpickle

# Executors that lack the package still get the operators' Python code.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
