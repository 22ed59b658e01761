"""Operators for preparing training text. Nothing else in the library imports this subpackage."""

import sys

from pyspark import cloudpickle

# Functions sent to Python workers carry the package's code with them, so executors need no copy of it on their path.
cloudpickle.register_pickle_by_value(sys.modules["motif_engine"])
