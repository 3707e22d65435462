"""blameflow: explanations of data errors, and the corpus operators beside them, on Spark."""

import sys

from pyspark import cloudpickle

# Functions sent to executors carry their code, so the cluster needs no copy of the package.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
