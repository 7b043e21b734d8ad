"""Training-data operators: sharding, deduplication, mixing, packing, scoring and filtering.

Nothing outside this subpackage imports it.  Functions that run on executors are shipped by
value, so a cluster needs none of these files on its workers.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
