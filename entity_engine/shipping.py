"""Python workers: they can import this package wherever the driver was started, and hold little."""

from __future__ import annotations

import contextlib
import ctypes
import gc
import os
import shutil
import tempfile

from pyspark.sql import SparkSession

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))


def ship(spark: SparkSession) -> None:
    """Add the package to the session's Python files, unless the workers' path has it."""
    path = os.environ.get("PYTHONPATH", "").split(os.pathsep)
    context = spark.sparkContext
    if ROOT in map(os.path.abspath, filter(None, path)) or os.path.exists("entity_engine/shipping.py") or getattr(context, "_entity_engine_shipped", False):
        return
    folder = tempfile.mkdtemp(prefix="package-")
    context.addPyFile(shutil.make_archive(f"{folder}/entity_engine_package", "zip", ROOT, "entity_engine"))
    context._entity_engine_shipped = True


BATCH_BYTES, MOST_BYTES = "spark.sql.execution.arrow.maxBytesPerBatch", 2 << 20


def small_batches(spark: SparkSession) -> None:
    """Arrow batches of at most 2 MB from now on: one is held several times over, in buffers beside the heap that outlive their tasks and in each worker."""
    now = spark._jsparkSession.sessionState().conf().arrowMaxBytesPerBatch()
    if not 0 < now <= MOST_BYTES:
        spark.conf.set(BATCH_BYTES, str(MOST_BYTES))


def let_go() -> None:
    """Give a worker's unused memory back to the system: a worker that waits counts against the next stage."""
    import pyarrow as pa

    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL(None).malloc_trim(0)
