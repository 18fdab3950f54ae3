"""Summaries of relational database schemas, computed with Spark.

Functions of this package that run in Python workers are sent to them by value, so that executors need not have the
package installed.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
