"""Range queries over boxes, indexed while they are answered."""

import sys

from pyspark import cloudpickle

# what runs in Python workers is pickled by value, so executors need no copy of the repository
cloudpickle.register_pickle_by_value(sys.modules[__name__])
