"""blockloom: record grouping (blocking) for Spark DataFrames.

The package registers itself for by-value pickling, so executors need no
installed copy of it.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
