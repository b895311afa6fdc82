"""edgelane: graph analytics on Spark DataFrames, built for very large edge tables."""

import sys

from pyspark import cloudpickle

__version__ = "0.1.0"

# Functions that run on executors travel with what they need of this package: executors need
# neither the package nor the driver's search path.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
