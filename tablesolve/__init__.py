"""tablesolve: cluster policies written as SQL, solved inside Spark.

Functions that run in Python workers travel with their code, so a cluster needs
no copy of this package on its executors.
"""

from __future__ import annotations

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])

__version__ = "0.1.0"
