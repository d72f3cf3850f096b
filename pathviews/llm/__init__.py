"""Operators for preparing training data; nothing outside this folder imports it."""

import sys

from pyspark import cloudpickle

# Executors need no copy of this package: its functions travel inside the tasks.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
