"""Content-addressed snapshot engine on Spark DataFrames.

Python functions of this package that run on executors are pickled by value, so a
cluster needs no copy of the package on its machines.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
