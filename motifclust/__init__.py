"""Local graph clustering by small subgraphs, expressed as Spark DataFrame plans.

The package is pickled by value, so that Python workers need no copy of it on
their path: functions that run on executors travel inside the task.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
