"""Projected-bin clustering on Spark: random projections, bin keys, merged histograms, cuts and cells."""

import sys

from pyspark import cloudpickle

# Workers of a cluster need not have the package installed: its functions travel by value.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
