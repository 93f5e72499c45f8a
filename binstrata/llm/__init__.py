"""Operators of a training-data pipeline: text and vector tables in, DataFrames out.

Nothing outside this subpackage imports it. Functions that run in Python workers are
shipped by value, so executors need no copy of the package.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
