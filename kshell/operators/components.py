"""Connected components by alternating star contractions over DataFrames.

Each round links every vertex's larger neighbours to the smallest vertex near it; the number
of rounds grows with the logarithm of the longest chain. Edges that are counted to be few are
settled in one task instead, without rounds. Only counts reach the driver.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from kshell.plans.rounds import forget, kept


#: Groups that the neighbours of one vertex are dealt to, as the least vertex of a large component gathers all others.
SALTS = 16
#: Distinct edges that one task settles; more are contracted by rounds.
RESIDUAL_EDGES = 400_000


def least_reachable(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(vertices on the edges, sorted; the smallest vertex that each of them reaches)."""
    ids, at = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b = at[: len(u)], at[len(u) :]
    root = np.arange(len(ids))
    while len(a):
        low, high = np.minimum(root[a], root[b]), np.maximum(root[a], root[b])
        a, b, low, high = (x[low < high] for x in (a, b, low, high))
        np.minimum.at(root, high, low)
        while (root != (above := root[root])).any():
            root = above
    return ids, ids[root]


def _in_one_task(edges: DataFrame) -> DataFrame:
    """(id, component) of a stored frame of few edges."""
    kind = edges.schema["u"].dataType.simpleString()

    def run(batches):
        sides = [pa.concat_arrays(x) for x in zip(*((batch.column("u"), batch.column("v")) for batch in batches), strict=True)]
        if sides:
            ids, least = least_reachable(*(x.to_numpy(zero_copy_only=False) for x in sides))
            yield pa.RecordBatch.from_arrays([pa.array(x, sides[0].type) for x in (ids, least)], ["id", "component"])

    return edges.coalesce(1).mapInArrow(run, f"id {kind}, component {kind}")


def _linked(pairs: DataFrame) -> DataFrame:
    """Each vertex ``u`` with its smallest neighbour or itself, and its neighbours ``v``."""
    dealt = pairs.withColumn("salt", F.pmod(F.xxhash64("v"), F.lit(SALTS)).cast("int"))
    least = dealt.groupBy("u", "salt").agg(F.min("v").alias("m"))
    least = least.withColumn("m", F.least(F.min("m").over(Window.partitionBy("u")), "u"))
    return dealt.join(least, ["u", "salt"]).select("u", "v", "m")


def connected_components(edges: DataFrame, max_rounds: int = 60, residual: int = RESIDUAL_EDGES) -> DataFrame:
    """(id, component) of all vertices on ``edges`` (u, v): the smallest vertex reachable. At most ``residual`` edges are
    settled in one task (0 forces rounds)."""
    now = kept(edges.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), "components")
    if residual and now.count() <= residual:
        return _in_one_task(now)
    before = None
    for _ in range(max_rounds):
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        large = _linked(both).where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        turned = large.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
        near = _linked(turned)
        small = near.select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(near.select("u", F.col("m").alias("v")))
        last, now = now, kept(small.where("u <> v").distinct(), "components")
        forget(last)
        sums = now.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if sums == before:
            roots = now.select(F.col("v").alias("id"), F.col("v").alias("component")).distinct()
            return now.select(F.col("u").alias("id"), F.col("v").alias("component")).unionByName(roots)
        before = sums
    raise RuntimeError("components did not settle")
