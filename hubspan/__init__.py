"""Hub-indexed proximity search over relational and semi-structured data on Spark."""

from pyspark import cloudpickle as _cloudpickle

# Python workers of a cluster need not have this package installed: what a task calls travels with it.
_cloudpickle.register_pickle_by_value(__import__(__name__))
