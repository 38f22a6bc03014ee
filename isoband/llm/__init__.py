"""Operators for preparing training data: scoring, near-duplicates, cleaning, mixing, tokenising, chat rendering.

Nothing else in the library imports this package.
"""

import sys

from pyspark import cloudpickle

# Functions sent to executors carry their code with them, so the cluster needs no copy of the package.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
