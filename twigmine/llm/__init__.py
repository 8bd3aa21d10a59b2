"""Operators of a training-data pipeline. Nothing outside this subpackage imports it."""

import sys

from pyspark import cloudpickle

# Executors need no copy of the repository: functions of this subpackage travel by value.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
