"""Training-data operators (text cleaning, classification, dedup, tokens, packing, vector search).

Nothing outside this folder imports it. Functions that run in Python workers are pickled by value, so executors need
no copy of the repository.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
