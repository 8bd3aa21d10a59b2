"""Frequent tree-shaped query patterns: mining them, and caching with them, on Spark."""

import sys

from pyspark import cloudpickle

# Executors need no copy of the repository: functions of the package travel by value.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
