"""Training-free synthesis of tabular data, one column at a time, as Spark plans.

Functions that run on executors are pickled by value, so a session whose Python
workers do not have the repository on their path can run them too.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
