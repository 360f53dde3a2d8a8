"""Views kept fresh from a stream of updates, and event-time helpers around it."""

from __future__ import annotations

import itertools

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from kshell.model import CoreView
from kshell.operators.batch import BatchPolicy, apply_batch
from kshell.operators.construct import core_by_keys
from kshell.sources.tables import commit_keyed, commit_snapshot, drop_versions, load_keyed, load_view, versions


def flushed(view: CoreView, frame: DataFrame, policy: BatchPolicy, mode: str = "exact") -> CoreView:
    """``view`` after the updates of ``frame``, in order of seq, at most about ``policy.max_ops`` a batch."""
    rows = frame.select("seq", "op", "u", "v")
    n = rows.count()
    if not n:
        return view
    cuts = [None, None]
    if n > policy.max_ops:
        parts = -(-n // policy.max_ops)
        at = rows.agg(F.percentile_approx("seq", [i / parts for i in range(1, parts)], 10_000)).first()[0]
        cuts = [None, *sorted(set(at)), None]
    for low, high in itertools.pairwise(cuts):
        some = rows if low is None else rows.where(F.col("seq") > low)
        view = apply_batch(view, some if high is None else some.where(F.col("seq") <= high), mode=mode)
    return view


def start_maintenance(updates: DataFrame, view_path: str, checkpoint_dir: str, *, policy: BatchPolicy | None = None, watermark: str | None = None, drain: bool = False, mode: str = "exact", keep: int | None = None):
    """Start a query that flushes each micro-batch into a new version of the view at ``view_path``.

    ``updates``: a stream of (seq, op, u, v, ts). A flush comes with the clock (``policy.max_age``) or, within a
    micro-batch, with each ``policy.max_ops`` operations. A version holds the changes alone, and all of the view once in
    a while (``tables.FULL_EVERY``); with ``keep``, versions that the last ``keep`` don't need are deleted. A micro-batch's
    number names the version, so a flush that is repeated after a failure leaves the view as it is. With
    ``watermark``, an update delivered twice counts once, and updates later than it are dropped and counted (``late_rows``)."""
    policy = policy or BatchPolicy()
    if watermark:
        updates = updates.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["seq", "op", "u", "v"])

    def flush(frame: DataFrame, epoch: int) -> None:
        spark = frame.sparkSession
        done = versions(spark, view_path)
        target = epoch + 1  # version 0 is the view before the stream
        if target in done:
            return
        view = load_view(spark, view_path, max(v for v in done if v < target))
        commit_snapshot(flushed(view, frame.persist(), policy, mode), view_path, target)
        frame.unpersist()
        if keep:
            drop_versions(spark, view_path, keep)

    writer = updates.writeStream.foreachBatch(flush).option("checkpointLocation", checkpoint_dir)
    writer = writer.trigger(availableNow=True) if drain else writer.trigger(processingTime=policy.max_age)
    return writer.start()


def changed_pairs(pairs: DataFrame, updates: DataFrame) -> DataFrame:
    """Distinct (key, id) after the last operation on each of ``updates`` (seq, op, u: key, v: id)."""
    clean = updates.where(F.col("u").isNotNull() & F.col("v").isNotNull() & F.col("op").isin("I", "D"))
    last = clean.groupBy(F.col("u").alias("key"), F.col("v").alias("id")).agg(F.max_by("op", F.struct("seq", "op")).alias("op"))
    both = pairs.select("key", "id", F.lit("I").alias("was")).join(last, ["key", "id"], "full_outer")
    return both.where(F.coalesce("op", "was") == "I").select("key", "id")


def start_keyed_maintenance(updates: DataFrame, view_path: str, checkpoint_dir: str, ks, *, max_age: str = BatchPolicy.max_age, drain: bool = False):
    """``start_maintenance`` for a graph in which ids that share a key are neighbours, where its edges are too many to store:
    ``updates`` are (seq, op, u, v, ts) with keys in u and ids in v, and a version holds (key, id) and the levels. A flush makes
    the levels anew from the pairs of key and id, at a cost that goes with these and not with the edges."""

    def flush(frame: DataFrame, epoch: int) -> None:
        spark = frame.sparkSession
        done = versions(spark, view_path)
        target = epoch + 1  # version 0 is the view before the stream
        if target not in done:
            pairs, _ = load_keyed(spark, view_path, max(v for v in done if v < target))
            commit_keyed(changed_pairs(pairs, frame), lambda rows: core_by_keys(rows, ks), view_path, target)

    writer = updates.writeStream.foreachBatch(flush).option("checkpointLocation", checkpoint_dir)
    return (writer.trigger(availableNow=True) if drain else writer.trigger(processingTime=max_age)).start()


def late_rows(query) -> int:
    """Updates that a watermark has dropped so far, as far as the query's progress is kept."""
    return sum(int(s.get("numRowsDroppedByWatermark", 0)) for p in query.recentProgress for s in p["stateOperators"])


def sliding_updates(events: DataFrame, pairs, ts: str, start, stop, step: str, length: str) -> DataFrame:
    """(seq, op, u, v): the update log of a window that moves over ``events`` by ``step``: at each position between
    ``start`` and ``stop`` (SQL timestamps), edges that appear in the last ``length`` and weren't there, and those that expire.
    ``pairs`` makes canonical edges (key columns kept), or keys and their ids, of events with a column ``at``, the position."""
    spread = events.withColumn("at", F.explode(F.sequence(F.lit(start).cast("timestamp"), F.lit(stop).cast("timestamp"), F.expr(f"INTERVAL {step}"))))
    seen = pairs(spread.where((F.col(ts) <= F.col("at")) & (F.col(ts) > F.col("at") - F.expr(f"INTERVAL {length}")))).select("at", "u", "v").distinct()
    gap = F.expr(f"INTERVAL {step}")
    now = seen.select("u", "v", "at", F.lit(1).alias("here"))
    then = seen.select("u", "v", (F.col("at") + gap).alias("at"), F.lit(1).alias("was"))
    both = now.join(then, ["u", "v", "at"], "full_outer").where("here is null or was is null")
    both = both.where(F.col("at") <= F.lit(stop).cast("timestamp"))
    return both.select(F.unix_seconds("at").alias("seq"), F.when(F.col("here").isNull(), "D").otherwise("I").alias("op"), "u", "v", F.col("at").alias("ts"))


def windows(events: DataFrame, length: str, slide: str | None = None, ts: str = "ts", watermark: str | None = None) -> DataFrame:
    """(window_start, n): tumbling or sliding counts."""
    events = events.withWatermark(ts, watermark) if watermark else events
    w: Column = F.window(ts, length, slide) if slide else F.window(ts, length)
    return events.groupBy(w.alias("w")).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("window_start"), "n")


def session_bursts(events: DataFrame, gap: str, key: str = "user_id", ts: str = "ts") -> DataFrame:
    """(key, session_start, n): bursts of one user as one group."""
    return events.groupBy(key, F.session_window(ts, gap).alias("s")).agg(F.count(F.lit(1)).alias("n")).select(key, F.col("s.start").alias("session_start"), "n")


def late_counts(events: DataFrame, window: str, delay: str, ts: str = "ts", arrival: str = "arrival", seconds: int = 86_400) -> DataFrame:
    """(window_start, n_kept, n_late): events judged by a watermark that trails the greatest time seen
    before their arrival by ``delay``; the running maximum is over batches of arrival. It is made within spans of
    ``seconds`` of arrival, each in its own task, and carried over by one row a span."""
    span = F.floor(F.unix_micros(F.col(arrival).cast("timestamp")) / (seconds * 1_000_000))
    step = events.groupBy(arrival).agg(F.max(ts).alias("top")).withColumn("span", span)
    tops = step.groupBy("span").agg(F.max("top").alias("top"))  # one row a span of arrival
    carried = tops.select("span", F.max("top").over(Window.orderBy("span").rowsBetween(Window.unboundedPreceding, -1)).alias("before"))
    own = F.max("top").over(Window.partitionBy("span").orderBy(arrival).rowsBetween(Window.unboundedPreceding, -1))
    seen = step.withColumn("own", own).join(carried, "span").select(arrival, F.greatest("own", "before").alias("seen"))
    late = F.coalesce(F.col(ts) < F.col("seen") - F.expr(f"INTERVAL {delay}"), F.lit(False))
    rows = events.join(seen, arrival)
    return rows.groupBy(F.window(ts, window)["start"].alias("window_start")).agg(F.count_if(~late).alias("n_kept"), F.count_if(late).alias("n_late"))


def running_degrees(updates: DataFrame) -> DataFrame:
    """(id, degree) per vertex kept as state of the stream: each change gives the new degree."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    ends = updates.select(F.explode(F.array("u", "v")).alias("id"), F.when(F.col("op") == "I", 1).otherwise(-1).alias("d"))

    def step(key, frames, state: GroupState):
        total = state.get[0] if state.exists else 0
        for frame in frames:
            total += int(frame["d"].sum())
        state.update((total,))
        yield pd.DataFrame({"id": [key[0]], "degree": [total]})

    kind = updates.schema["u"].dataType.simpleString()
    return ends.groupBy("id").applyInPandasWithState(step, f"id {kind}, degree bigint", "total bigint", "update", GroupStateTimeout.NoTimeout)
