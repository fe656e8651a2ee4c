"""Storage and replay-fidelity methods of web archives with script-heavy pages, on Spark."""

import sys

from pyspark import cloudpickle

# Python workers get these functions by value, so that executors need no copy of the package.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
