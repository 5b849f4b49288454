"""pixelmill: batch vision and vector analytics expressed as Spark DataFrame programs."""

from pyspark import cloudpickle as _cloudpickle

# Executors may not have this package installed: ship its functions by value.
_cloudpickle.register_pickle_by_value(__import__(__name__))
