"""Training-data operators: deduplication, filtering, counting, formatting and packing of large text corpora.

Nothing else in the library imports this subpackage.
"""

from pyspark import cloudpickle as _cloudpickle
import sys as _sys

# Executors need not have this package installed: its functions travel with the task.
_cloudpickle.register_pickle_by_value(_sys.modules[__name__])
