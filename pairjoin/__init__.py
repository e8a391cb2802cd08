"""Exclusive-pair assignment engine on Spark: joins, monitoring, measures and the operators around them."""

import sys

from pyspark import cloudpickle

# Functions sent to executors travel by value: workers need numpy and pyarrow, not this package.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
