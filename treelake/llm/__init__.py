"""Training-data operators. Nothing outside this subpackage imports it.

Functions that run in Python workers are pickled by value, so executors need no
copy of the repository on their path.
"""

from pyspark import cloudpickle

import treelake

cloudpickle.register_pickle_by_value(treelake)
