"""Breadth-first search over very large graphs on Spark, with degree-hybrid edge placement."""

import os
import sys
from pathlib import Path

from pyspark import cloudpickle

_ROOT = Path(__file__).resolve().parents[1]
_SEEN = [Path(p or ".").resolve() for p in os.environ.get("PYTHONPATH", "").split(os.pathsep) if p] + [Path.cwd()]
if _ROOT not in _SEEN:  # workers could not import the package by name: ship its functions whole
    cloudpickle.register_pickle_by_value(sys.modules[__name__])
