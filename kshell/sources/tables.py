"""Tables, edge lists, update streams and versioned snapshots."""

from __future__ import annotations

import functools as ft

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from kshell.model import CoreSpec, CoreView

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: A full snapshot is written once in so many versions; the others hold their changes.
FULL_EVERY = 8
UPDATES = "seq bigint, op string, u {kind}, v {kind}, ts timestamp"


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    if name not in TABLES:
        raise ValueError(name)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def load_edge_list(spark: SparkSession, path: str, *, sep: str = "\t", comment: str = "#", kind: str = "bigint", form: str = "csv") -> DataFrame:
    """(u, v) from text, CSV or JSON files of edges; lines that begin with ``comment`` are left out."""
    schema = f"u {kind}, v {kind}"
    if form == "json":
        return spark.read.schema(schema).json(path)
    return spark.read.schema(schema).csv(path, sep=sep, comment=comment)


def read_update_stream(spark: SparkSession, path: str, kind: str = "bigint", *, form: str = "parquet", max_files: int = 1, schema: StructType | str | None = None) -> DataFrame:
    """A stream of (seq, op, u, v, ts)."""
    return spark.readStream.schema(schema or UPDATES.format(kind=kind)).option("maxFilesPerTrigger", max_files).format(form).load(path)


def rate_stream(spark: SparkSession, rows_per_second: int = 10) -> DataFrame:
    """Synthetic inserts for tests."""
    rows = spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()
    return rows.select(F.col("value").alias("seq"), F.lit("I").alias("op"), (F.col("value") % 97).alias("u"), (F.col("value") * 7 % 89 + 100).alias("v"), F.col("timestamp").alias("ts"))


def _fs(spark: SparkSession, path: str):
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    return where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), where


def exists(spark: SparkSession, path: str) -> bool:
    fs, where = _fs(spark, path)
    return fs.exists(where)


def versions(spark: SparkSession, path: str) -> list[int]:
    """Committed versions: those that hold the marker that is written last."""
    fs, where = _fs(spark, path)
    if not fs.exists(where):
        return []
    found = [s.getPath().getName() for s in fs.listStatus(where)]
    return sorted(int(n[1:]) for n in found if n.startswith("v") and n[1:].isdigit() and exists(spark, f"{path}/{n}/spec/_SUCCESS"))


def _full(spark: SparkSession, path: str, version: int) -> bool:
    return exists(spark, f"{path}/v{version}/edges")


def commit_snapshot(view: CoreView, path: str, version: int, *, full_every: int = FULL_EVERY) -> None:
    """Write a version; a version that is there already is left alone, so a repeated flush does no harm. A view that is
    known to be the version before with bounded changes is written as these changes alone; once in ``full_every``
    versions, and whenever the changes aren't known, all of it is written (compaction)."""
    spark = view.edges.sparkSession
    base, done = f"{path}/v{version}", versions(spark, path)
    if version in done:
        return
    since = 0  # versions after the last full one
    for v in reversed([v for v in done if v < version]):
        if _full(spark, path, v):
            break
        since += 1
    if done and view.changes and since + 1 < full_every:
        edges, rows = (ft.reduce(DataFrame.unionByName, [x[i].withColumn("step", F.lit(n)) for n, x in enumerate(view.changes)]) for i in (0, 1))
        edges.coalesce(1).write.mode("overwrite").parquet(f"{base}/edge_changes")
        rows.coalesce(1).write.mode("overwrite").parquet(f"{base}/vertex_changes")
    else:
        view = view.counted()
        view.vertices.write.mode("overwrite").parquet(f"{base}/vertices")
        split = "part" in view.edges.columns
        writer = (view.edges.repartition("part") if split else view.edges.select("src", "dst")).write.mode("overwrite")
        (writer.partitionBy("part") if split else writer).parquet(f"{base}/edges")
    spark.createDataFrame([(list(view.spec.ks), view.parts)], "ks array<int>, parts int").coalesce(1).write.mode("overwrite").parquet(f"{base}/spec")


def load_view(spark: SparkSession, path: str, version: int | None = None) -> CoreView:
    """A committed version, the last one by default: the last full version up to it with the later changes laid over."""
    done = versions(spark, path)
    version = max(done) if version is None else version
    chain = []
    for v in reversed([v for v in done if v <= version]):
        chain.append(v)
        if _full(spark, path, v):
            break
    base, *later = reversed(chain)
    spec = spark.read.parquet(f"{path}/v{base}/spec").first()
    view = CoreView(spark.read.parquet(f"{path}/v{base}/edges"), spark.read.parquet(f"{path}/v{base}/vertices"), CoreSpec(spec["ks"]), parts=spec["parts"])
    if not later:
        return view

    def latest(name: str, keys: list[str]) -> DataFrame:
        """The last change of each key over all later versions; bounded, as each version's changes are."""
        rows = ft.reduce(DataFrame.unionByName, [spark.read.parquet(f"{path}/v{v}/{name}").withColumn("version", F.lit(v)) for v in later])
        rest = [c for c in rows.columns if c not in (*keys, "version", "step")]
        return rows.groupBy(*keys).agg(F.max_by(F.struct(*rest), F.struct("version", "step")).alias("x")).select(*keys, "x.*")

    return view.laid_over(latest("edge_changes", ["src", "dst"]), latest("vertex_changes", ["id"])).with_(overlays=len(later))


def commit_keyed(pairs: DataFrame, levels, path: str, version: int) -> None:
    """Write a version of a view that is kept as distinct (key, id): these and the result of ``levels`` on them, (id, level). A
    version that is there already is left alone; the one before it is kept for readers, older ones are deleted."""
    spark = pairs.sparkSession
    base, done = f"{path}/v{version}", versions(spark, path)
    if version in done:
        return
    pairs.write.mode("overwrite").parquet(f"{base}/pairs")
    levels(spark.read.schema(pairs.schema).parquet(f"{base}/pairs")).write.mode("overwrite").parquet(f"{base}/vertices")
    spark.createDataFrame([(version,)], "version bigint").coalesce(1).write.mode("overwrite").parquet(f"{base}/spec")
    for v in [v for v in done if v < version][:-1]:
        fs, where = _fs(spark, f"{path}/v{v}")
        fs.delete(where, True)


def load_keyed(spark: SparkSession, path: str, version: int | None = None) -> tuple[DataFrame, DataFrame]:
    """(key, id) and (id, level) of a committed version, the last one by default."""
    base = f"{path}/v{max(versions(spark, path)) if version is None else version}"
    return spark.read.parquet(f"{base}/pairs"), spark.read.parquet(f"{base}/vertices")


def drop_versions(spark: SparkSession, path: str, keep: int = 2) -> list[int]:
    """Delete versions that the last ``keep`` don't need; returns those deleted."""
    done = versions(spark, path)
    first = next((v for v in reversed(done[: max(0, len(done) - keep) + 1]) if _full(spark, path, v)), None)
    old = [v for v in done if first is not None and v < first]
    for v in old:
        fs, where = _fs(spark, f"{path}/v{v}")
        fs.delete(where, True)
    return old


def append_delta(net: DataFrame, path: str, version: int) -> None:
    """Keep net edge changes (op, u, v) beside a snapshot, for structural updates whose levels are worked out later."""
    net.withColumn("version", F.lit(version)).write.mode("append").partitionBy("version").parquet(f"{path}/deltas")


def _late(spark: SparkSession, path: str, version: int) -> DataFrame | None:
    if not exists(spark, f"{path}/deltas"):
        return None
    late = spark.read.parquet(f"{path}/deltas").where(F.col("version") > version)
    return late.groupBy("u", "v").agg(F.max_by("op", "version").alias("op"), F.max("version").alias("seq"))


def merged_edges(spark: SparkSession, path: str, version: int) -> DataFrame:
    """The edges of a snapshot with its later deltas, the last change of an edge counting."""
    view, late = load_view(spark, path, version), _late(spark, path, version)
    if late is None:
        return view.edges.select("src", "dst")
    from kshell.operators.counters import changed_edges

    return changed_edges(view.edges, late)


def compact(spark: SparkSession, path: str, version: int) -> CoreView:
    """A new snapshot from a base and its deltas: they are one batch for the base's levels and counters."""
    from kshell.operators.batch import apply_batch

    late = _late(spark, path, version)
    last = late.agg(F.max("seq")).first()[0] if late is not None else None
    if last is None:
        return load_view(spark, path, version)
    view = apply_batch(load_view(spark, path, version), late.select("seq", "op", "u", "v"))
    commit_snapshot(view, path, int(last), full_every=1)
    return load_view(spark, path, int(last))
