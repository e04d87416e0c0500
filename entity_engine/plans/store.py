"""Results that several queries of one session share: written once to the shared folder, read from there."""

from __future__ import annotations

import threading
import uuid
from collections import defaultdict
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession

from .lineage import folder

_PATHS: dict[tuple[str, str], str] = {}
_LOCKS: dict[tuple[str, str], threading.RLock] = defaultdict(threading.RLock)


def stored(spark: SparkSession, key: str, make: Callable[[str], None]) -> str:
    """The folder that ``make(path)`` filled for this key in this session."""
    own = (spark.sparkContext.applicationId, key)
    with _LOCKS[own]:
        if own not in _PATHS:
            path = f"{folder(spark)}/store-{uuid.uuid4().hex}"
            make(path)
            _PATHS[own] = path
        return _PATHS[own]


def made(spark: SparkSession, key: str) -> bool:
    """Whether this session has the folder of this key already."""
    return (spark.sparkContext.applicationId, key) in _PATHS


def frame(spark: SparkSession, key: str, make: Callable[[], DataFrame]) -> DataFrame:
    return spark.read.parquet(stored(spark, key, lambda path: make().write.parquet(path)))


def together(spark: SparkSession, *jobs: Callable[[], DataFrame]) -> list[DataFrame]:
    """The results of jobs that run side by side: one's last long tasks leave cores to the others."""
    with ThreadPoolExecutor(len(jobs)) as pool:
        return [x.result() for x in [pool.submit(inheritable_thread_target(spark)(job)) for job in jobs]]
