"""Schematic network maps on Spark.

The package is registered for pickling by value, so that functions which run on
executors carry their own code and need no copy of the repository there.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
