"""Weather-aware analysis of thermal energy readings on Spark DataFrames.

The package is pickled by value, so Python functions reach executors that do not
have it installed.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
