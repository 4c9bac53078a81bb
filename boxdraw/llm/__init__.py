"""Operators for preparing training data, beside the sampling engine.

Nothing outside this folder imports it.  Its Python functions are pickled by value, so executors
need no copy of this package.
"""

from pyspark import cloudpickle as _cloudpickle

import boxdraw

_cloudpickle.register_pickle_by_value(boxdraw)
