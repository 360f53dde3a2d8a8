"""Bulk-synchronous rounds: state is written between rounds, one action settles whether to go on."""

from __future__ import annotations

import atexit
import os
import tempfile
import time
import uuid
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_local_dirs: dict[str, str] = {}
_made: list[tuple[SparkSession, str]] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder that the driver and all executors share: spark.checkpoint.dir. Where none is set, a temporary one if
    all run on this machine (local mode, as in tests); an error otherwise."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    sc = spark.sparkContext
    if not sc.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
    if sc.applicationId not in _local_dirs:
        _local_dirs[sc.applicationId] = os.path.realpath(tempfile.mkdtemp(prefix="kshell-"))
    return _local_dirs[sc.applicationId]


def delete_path(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


@atexit.register
def _clean_up() -> None:
    for spark, path in _made:
        try:
            delete_path(spark, path)
        except Exception:  # noqa: BLE001  the session may be gone by then
            return


def scratch(spark: SparkSession, name: str) -> str:
    """A fresh path in the shared folder, removed when the driver ends."""
    path = f"{shared_dir(spark)}/kshell-{uuid.uuid4().hex[:12]}-{name}"
    _made.append((spark, path))
    return path


def kept(df: DataFrame, name: str = "state", *, partition: str | None = None, compression: str = "zstd") -> DataFrame:
    """``df`` written to the shared folder and read back: its lineage is cut, and lost executors do no harm."""
    spark = df.sparkSession
    path = scratch(spark, name)
    writer = df.write.option("compression", compression)
    (writer.partitionBy(partition) if partition else writer).parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._kept_at = path
    return out


def forget(df: DataFrame | None) -> None:
    """Delete a kept frame that nothing reads any more."""
    path = getattr(df, "_kept_at", None)
    if path:
        delete_path(df.sparkSession, path)
        _made.remove((df.sparkSession, path))
        df._kept_at = None


def bounded_broadcast(df: DataFrame, rows: int = 100_000) -> DataFrame:
    """A broadcast hint for a stored frame that is counted to hold at most ``rows`` rows."""
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df


@dataclass
class Metrics:
    """Rows of the work counters: run, phase, k, round, rows_in, changed, edge_visits, millis."""

    run: str = "run"
    rows: list[tuple] = field(default_factory=list)

    def add(self, phase: str, k: int, round_: int, rows_in: int = 0, changed: int = 0, edge_visits: int = 0, millis: int = 0) -> None:
        self.rows.append((self.run, phase, k, round_, rows_in, changed, edge_visits, millis))

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.rows, "run string, phase string, k int, round int, rows_in bigint, changed bigint, edge_visits bigint, millis bigint")

    def total(self, column: int = 6) -> int:
        return sum(r[column] for r in self.rows)


def run_until_stable(state: DataFrame, step: Callable[[DataFrame, int], DataFrame], changed: Callable[[DataFrame], DataFrame], *, max_rounds: int = 200, metrics: Metrics | None = None, phase: str = "round", k: int = 0) -> DataFrame:
    """Apply ``step(state, round)`` until ``changed(new state)``, an aggregate of one row (changed, visits),
    says that nothing changed; a kept state is deleted when the next one is written. Raises when ``max_rounds`` is passed: an unfinished state is never returned."""
    for n in range(1, max_rounds + 1):
        began = time.time()
        before, state = state, kept(step(state, n))
        moved, visits = changed(state).first()
        forget(before)
        if metrics is not None:
            metrics.add(phase, k, n, changed=moved or 0, edge_visits=visits or 0, millis=int(1000 * (time.time() - began)))
        if not moved:
            return state
    raise RuntimeError(f"{phase} did not settle within {max_rounds} rounds")
