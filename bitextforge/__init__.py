"""bitextforge: a Spark-native engine for adapting translation models to a domain.

Python functions handed to Spark are shipped by value, so executors need no copy of
this package on their path.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
