"""A Spark-native engine that discovers useful features in large collections of tables."""

import sys

from pyspark import cloudpickle

# Executors need no copy of this package: functions that Spark ships carry their code with them.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
