"""Training-data operators. Nothing else in the library imports this subpackage."""

from pyspark import cloudpickle

import geosyn

# Workers may not have this package: functions sent to them travel by value.
cloudpickle.register_pickle_by_value(geosyn)
