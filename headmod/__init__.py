"""Head/modifier query analytics on Spark DataFrames.

Functions that run in Python workers are shipped by value, so executors need
the package's requirements but not the package itself.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
