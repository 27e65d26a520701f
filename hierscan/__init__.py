"""hierscan: hierarchical, reference-driven anomaly detection on Spark.

The package is shipped to Python workers by value, so that a session started
elsewhere (other working directory, other PYTHONPATH) can run its kernels.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
