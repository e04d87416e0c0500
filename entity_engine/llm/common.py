"""Shared plumbing: table access, reliable checkpoints and Arrow batch mapping."""

from __future__ import annotations

import contextlib
import ctypes
import gc
import tempfile
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from ..shipping import ship


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    """One of the given tables; a file or a folder of files."""
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder that all executors share: the session's ``spark.checkpoint.dir``.

    Only a session on one machine that names none (tests) gets a folder of its own.
    """
    context = spark.sparkContext
    if context._jsc.sc().getCheckpointDir().isEmpty():
        named = context.getConf().get("spark.checkpoint.dir")
        if not named and not context.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        context.setCheckpointDir(named or tempfile.mkdtemp(prefix="checkpoint-"))
    return context._jsc.sc().getCheckpointDir().get()


def checkpointed(df: DataFrame) -> DataFrame:
    """Write ``df`` to the shared folder and read it from there."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


BATCH_ROWS = "spark.sql.execution.arrow.maxRecordsPerBatch"
#: What a worker process keeps between tasks: one operator's tables.
_HELD: dict[object, object] = {}


def let_go() -> None:
    """Give unused memory back to the system, so that idle tables of a worker don't count against the next stage."""
    _HELD.clear()
    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL(None).malloc_trim(0)


def keep_only(key: object) -> None:
    """Let go of everything, unless what is held is of this key.  (By name: a nested function would take a copy of the table along.)"""
    if key not in _HELD:
        let_go()


def held(key: object, make: Callable[[], object]) -> object:
    """``make()``, kept in this worker until another operator's task runs in it."""
    if key not in _HELD:
        let_go()
        _HELD[key] = make()
    return _HELD[key]


def map_arrow(df: DataFrame, fn: Callable[[pa.RecordBatch], dict], schema: str, rows: int = 2048, keeps: object = None) -> DataFrame:
    """Apply ``fn`` to record batches of at most ``rows`` rows.

    keeps: the key of what ``fn`` holds in the worker; anything else held there is let go.

    ``fn`` returns a dict of columns, in the order of ``schema``; the columns may
    have another length than the batch.
    """
    ship(df.sparkSession)
    if int(df.sparkSession.conf.get(BATCH_ROWS)) > 1024:
        df.sparkSession.conf.set(BATCH_ROWS, "1024")  # texts are long; a batch is held several times over
    target = pa_schema(df.sparkSession, schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keep_only(keeps)
        for batch in batches:
            for at in range(0, batch.num_rows, rows):
                out = fn(batch.slice(at, rows))
                arrays = [x if isinstance(x, pa.Array) and x.type == f.type else pa.array(x, type=f.type) for x, f in zip(out.values(), target, strict=True)]
                yield pa.RecordBatch.from_arrays(arrays, schema=target)

    return df.mapInArrow(run, schema)


def fresh(names: list[str], *wanted: str) -> list[str]:
    """Column names like the wanted ones that none of ``names`` equals, whatever their case."""
    taken, out = {n.lower() for n in names}, []
    for w in wanted:
        while w.lower() in taken:
            w += "_"
        taken.add(w.lower())
        out.append(w)
    return out


def pa_schema(spark: SparkSession, ddl: str) -> pa.Schema:
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import StructType

    return to_arrow_schema(StructType.fromDDL(ddl))
