"""panelgroup: grouping of many short time series for pooled forecasting, on Spark.

The functions that run inside Python workers are pickled by value, so executors need no copy of
this package on their path.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
