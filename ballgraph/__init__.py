"""ballgraph: connected components and their baselines as DataFrame plans."""

import sys

from pyspark import cloudpickle

__version__ = "0.1.0"

# Executors need no copy of the package: its functions travel by value.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
