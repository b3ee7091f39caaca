"""Approximate dictionary extraction for Spark.

Functions of this package run inside Python workers of the executors.  The
package is pickled by value, so a cluster needs no copy of it on its nodes.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
