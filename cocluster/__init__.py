"""cocluster: dense co-clustering of documents and words on Spark DataFrames."""

import sys

from pyspark.cloudpickle import register_pickle_by_value

# Workers of a remote cluster need not have this package installed: its
# functions travel with the task.
register_pickle_by_value(sys.modules[__name__])

__version__ = "0.1.0"
