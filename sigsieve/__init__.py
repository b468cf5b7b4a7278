"""Signature sieve: multi-pattern matching on Spark behind a safe q-gram pre-filter.

Kernels run on executors; registering the package for pickling by value means a
worker needs only Python, numpy and pyarrow, not this repository on its path.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
