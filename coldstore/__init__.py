"""coldstore: economical long-term archives on Spark DataFrames.

Functions of this package travel to the executors by value, so a cluster needs
the package on the driver only.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])

__version__ = "0.1.0"
