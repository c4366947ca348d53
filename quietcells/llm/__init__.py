"""Training-data operators: one module per operator, registry in ``queries``.

Nothing outside this subpackage imports it.  Its functions travel to Python
workers by value, so a cluster needs no copy of the repository on executors.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
