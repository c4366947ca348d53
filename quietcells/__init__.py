"""quietcells: differentially private histogram release and query answering on Spark."""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
