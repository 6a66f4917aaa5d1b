"""tally: approximate counting filters and text-corpus operators on Spark DataFrames."""

import sys

from pyspark import cloudpickle

# Python functions travel to executors by value, so a cluster needs no installed copy.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
