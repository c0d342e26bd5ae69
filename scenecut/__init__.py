"""Scene boundaries of long ordered sequences, as DataFrame plans."""

import sys

from pyspark import cloudpickle

# Functions of this package travel to the executors inside their closures, so executors need no copy of it.
cloudpickle.register_pickle_by_value(sys.modules[__name__])

__version__ = "0.1.0"
