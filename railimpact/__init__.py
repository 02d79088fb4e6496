"""Impact of rail disruptions on riders, and the DataFrame operators around it."""

import os
import sys
from pathlib import Path

from pyspark import cloudpickle

# Python workers import this package where its root is on their path; elsewhere its functions travel by value.
if str(Path(__file__).resolve().parents[1]) not in os.environ.get("PYTHONPATH", "").split(os.pathsep):
    cloudpickle.register_pickle_by_value(sys.modules[__name__])
