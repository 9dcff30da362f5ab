"""Approximate string joins over positional grams, as ordinary Spark plans."""

import sys

from pyspark import cloudpickle

# Executors need no installed copy of this package: its functions travel inside the plan.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
