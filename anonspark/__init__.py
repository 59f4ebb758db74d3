"""Group-moment anonymization and training-data operators on PySpark DataFrames."""

import sys as _sys

from pyspark.cloudpickle import register_pickle_by_value as _by_value

# Kernels travel with the tasks, so executors need no installed copy of this package.
_by_value(_sys.modules[__name__])
