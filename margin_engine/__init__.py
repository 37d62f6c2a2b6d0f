"""Spark-native maximum-margin analytics.

The package ships its own functions to Python workers by value, so a session
whose executors cannot import it (a notebook, a plain ``spark-submit`` of one
file) can still run every operator.
"""

from __future__ import annotations

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
