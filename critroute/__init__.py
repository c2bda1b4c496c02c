"""Constrained route queries over multi-criteria graphs, declared as Spark plans."""

import sys

from pyspark import cloudpickle

# Python workers get this package's functions with the plan; nothing has to be installed on executors.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
