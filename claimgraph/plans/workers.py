"""Let Python workers import this package."""

from __future__ import annotations

import os

from pyspark.sql import SparkSession

_ROOT = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))


#: Workers are reused by later stages: what one has freed goes back to the system instead of staying with it.
_MEMORY = {"ARROW_DEFAULT_MEMORY_POOL": "system", "MALLOC_ARENA_MAX": "2", "MALLOC_MMAP_THRESHOLD_": str(8 << 20), "MALLOC_TRIM_THRESHOLD_": str(64 << 20)}

#: Tasks share the cores already, so a task's linear algebra takes one.
_MEMORY |= {"OPENBLAS_NUM_THREADS": "1", "OMP_NUM_THREADS": "1", "MKL_NUM_THREADS": "1"}


#: Rows of an Arrow batch where the session has Spark's default of 10,000: texts are long, and a batch is held whole.
_ROWS = "spark.sql.execution.arrow.maxRecordsPerBatch", "10000", "1000"


def reach_workers(spark: SparkSession) -> None:
    """Name this checkout in the workers' import path, and how they hold memory unless that is set. Works on a started
    session; a cluster also takes ``--py-files``."""
    key, usual, rows = _ROWS
    if spark.conf.get(key) == usual:
        spark.conf.set(key, rows)
    env = spark.sparkContext.environment
    for name, value in _MEMORY.items():
        env.setdefault(name, value)
    paths = [p for p in env.get("PYTHONPATH", "").split(os.pathsep) if p]
    if _ROOT not in paths:
        env["PYTHONPATH"] = os.pathsep.join([*paths, _ROOT])
