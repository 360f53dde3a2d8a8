"""Exact Jaccard self-join of word-shingle sets with signature trees, and its components.

Equal sets are one class. Two sets that link share ``l`` tokens among the first
``n - ceil(t n) + l`` of each in one global order of tokens (tokens that a bounded sample shows to
be frequent come last), so a class with fewer than ``l`` such tokens in any other class is alone,
and the others meet in buckets of these tokens and of a size band; larger buckets are dealt
out as pairs of blocks. A first round verifies each member of a bucket
against one member of it and finds components; then, in buckets that still hold several
components, a signature tree (leaves: members; nodes: OR-combined token bitmaps and size ranges) is
traversed against itself, a pair of nodes being left out if it lies in one component or if the
largest possible overlap is too small. All that survives is verified on the whole sets.
No link between different components is lost, so the components are exact.

Two sets that link lie in one component, so all links are found within components: ``linked_pairs``
and ``join_links`` compare every two classes of a component on their whole sets, in pairs of blocks.

Cases: null and empty texts have an empty set and link with nothing; texts of fewer words than a
shingle are one shingle; repeated rows are one class (rows of one doc_id count as one document);
ties take the smallest doc_id; empty tables give no rows; extra columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from kshell.llm import common, shingles
from kshell.operators.components import connected_components

Threshold = tuple[int, int]
THRESHOLD: Threshold = (90, 100)  # (a, b): b * intersection >= a * union
#: Expected rows of the sample that orders tokens, drawn by the hash of doc_id (it affects speed alone), in how many of its documents a frequent token is, and the most such tokens.
ORDER_SAMPLE, ORDER_LEAST, ORDER_TOKENS = 20_000, 3, 200_000
BLOCK = 2048
#: Groups that the rows of one class of equal sets are dealt to.
SALTS = 16
#: Classes and tokens in a block of a component whose classes are all compared; columns of a product.
LINK_BLOCK, LINK_TOKENS, COLUMNS = 256, 1 << 20, 4096
LEAF, FAN = 16, 8
MAX_BITS = 1 << 15
FEATURES = "doc_id bigint, n bigint, d1 bigint, d2 bigint, prefix binary, bits binary"


def _signed(x: np.ndarray) -> np.ndarray:
    return x.view(np.int64)


def bitmap(tokens: np.ndarray) -> bytes:
    """Token bitmap of about eight bits a token, a power of two wide."""
    width = min(MAX_BITS, max(64, 8 << max(0, len(tokens) - 1).bit_length()))
    bits = np.zeros(width, dtype=np.uint8)
    bits[(tokens >> np.uint64(20)) & np.uint64(width - 1)] = 1
    return np.packbits(bits, bitorder="little").tobytes()


def narrowed(raw: bytes, width: int) -> np.ndarray:
    """A bitmap as 64-bit words, halves OR-ed together until it is ``width`` bits."""
    x = np.frombuffer(raw, dtype="<u8")
    while len(x) * 64 > width:
        x = x[: len(x) // 2] | x[len(x) // 2 :]
    return x


def least_overlap(n: np.ndarray, m: np.ndarray, t: Threshold = THRESHOLD) -> np.ndarray:
    """The smallest intersection with which sets of sizes ``n`` and ``m`` link."""
    a, b = t
    return -(-(a * (n + m)) // (a + b))


def shared_least(n: int) -> int:
    """``l`` for a set of ``n`` tokens; it never falls as ``n`` grows, so the smaller set's holds for a pair."""
    return 1 + n // 20


def frequent_tokens(docs: DataFrame, k: int) -> np.ndarray:
    """Tokens that many documents of a bounded sample share, sorted. Only the order of tokens, not any result, depends on them."""

    def run(batches):
        for part in common.pieces(batches):
            sets = shingles.shingle_sets(common.texts_of(part.column("text")), k)
            yield pa.RecordBatch.from_arrays([pa.array(_signed(np.concatenate(sets)))], ["token"])

    rows = docs.count()
    if not rows:
        return np.zeros(0, np.uint64)
    share = min(1.0, ORDER_SAMPLE / rows)
    sampled = docs.where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 40)) < int(share * (1 << 40)) + 1).select("text")
    counts = sampled.mapInArrow(run, "token bigint").groupBy("token").count().where(F.col("count") >= ORDER_LEAST)
    found = counts.orderBy(F.desc("count")).limit(ORDER_TOKENS).toArrow().column("token").to_numpy()
    return np.sort(found.view(np.uint64))


def features(docs: DataFrame, k: int = 3, frequent: np.ndarray | None = None, t: Threshold = THRESHOLD) -> DataFrame:
    """Per document: set size, digest, the tokens of its prefix, and its token bitmap."""
    last = common.bound_batches(docs).sparkSession.sparkContext.broadcast(frequent if frequent is not None else np.zeros(0, np.uint64))

    def run(batches):
        often = last.value
        for part in common.pieces(batches):
            sets = shingles.shingle_sets(common.texts_of(part.column("text")), k)
            n, marks, prefixes, maps = [], [], [], []
            for s in sets:
                n.append(len(s))
                marks.append(shingles.digest(s))
                size = min(len(s), len(s) - -(-t[0] * len(s) // t[1]) + shared_least(len(s)))
                if len(often) and size:
                    at = np.searchsorted(often, s)
                    late = often[np.minimum(at, len(often) - 1)] == s
                    s = np.concatenate([s[~late], s[late]]) if late.any() else s
                prefixes.append(s[:size].tobytes())
                maps.append(bitmap(s))
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(n, pa.int64()), pa.array([x[0] for x in marks], pa.int64()), pa.array([x[1] for x in marks], pa.int64()), pa.array(prefixes, pa.binary()), pa.array(maps, pa.binary())], ["doc_id", "n", "d1", "d2", "prefix", "bits"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, FEATURES)


def prefix_tokens(reps: DataFrame) -> DataFrame:
    """(rep, n, token) from (doc_id, n, prefix)."""

    def run(batches):
        for batch in batches:
            found = [np.frombuffer(x.as_buffer(), dtype="<i8") for x in batch.column("prefix")]
            index = pa.array(np.repeat(np.arange(len(found)), [len(x) for x in found]))
            token = pa.array(np.concatenate(found) if found else np.zeros(0, np.int64))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id").take(index), batch.column("n").take(index), token], ["rep", "n", "token"])

    return reps.select("doc_id", "n", "prefix").mapInArrow(run, "rep bigint, n bigint, token bigint")


def verified(docs: DataFrame, pairs: DataFrame, k: int = 3, salt_rows: int = 256, t: Threshold = THRESHOLD) -> DataFrame:
    """Those of ``pairs`` (a, b), a stored frame, whose whole sets link. Sets meet their ``a`` side, which is sent
    once for about ``salt_rows`` partners; a task holds one set and reads the partners as a stream."""
    sized = pairs.groupBy("a").agg(F.count(F.lit(1)).alias("c")).select("a", F.ceil(F.col("c") / salt_rows).cast("int").alias("salts"))
    salted = pairs.join(sized, "a").select("a", "b", F.pmod(F.xxhash64("b"), F.col("salts")).cast("int").alias("salt"))
    salted = common.stored(salted, "pairs")
    need = salted.select(F.col("a").alias("id"), F.col("a").alias("key"), "salt", F.lit(0).alias("kind")).distinct()
    need = need.unionByName(salted.select(F.col("b").alias("id"), F.col("a").alias("key"), "salt", F.lit(1).alias("kind")))
    need = common.small(common.stored(need, "needed-sets"))
    texts = docs.select(F.col("doc_id").cast("long").alias("id"), F.col("text").cast("string").alias("text")).join(need, "id")

    def sets(batches):
        for part in common.pieces(batches):
            made = [s.tobytes() for s in shingles.shingle_sets(common.texts_of(part.column("text")), k)]
            yield pa.RecordBatch.from_arrays([part.column(c) for c in ("key", "salt", "kind", "id")] + [pa.array(made, pa.binary())], ["key", "salt", "kind", "id", "tokens"])

    def meet(batches):
        key, hub = None, None
        for batch in batches:
            a, b = [], []
            for this, salt, kind, other, raw in zip(*(batch.column(c).to_pylist() for c in ("key", "salt", "kind", "id", "tokens")), strict=True):
                if kind == 0:
                    key, hub = (this, salt), np.frombuffer(raw, dtype=np.uint64)
                elif key == (this, salt):
                    s = np.frombuffer(raw, dtype=np.uint64)
                    both = len(np.intersect1d(hub, s, assume_unique=True))
                    if both and t[1] * both >= t[0] * (len(hub) + len(s) - both):
                        a.append(this)
                        b.append(other)
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])

    kept = texts.mapInArrow(sets, "key bigint, salt int, kind int, id bigint, tokens binary")
    return kept.repartition("key", "salt").sortWithinPartitions("key", "salt", "kind").mapInArrow(meet, "a bigint, b bigint")


class SignatureTree:
    """Members of a bucket under nodes that hold OR-combined bitmaps, size ranges and components."""

    def __init__(self, bits: np.ndarray, sizes: np.ndarray, group: np.ndarray, t: Threshold = THRESHOLD):
        self.t = t
        order = np.lexsort((*bits.T[::-1], group))
        self.order, self.bits, self.sizes, self.group = order, bits[order], sizes[order], group[order]
        ones = np.bitwise_count(self.bits).sum(axis=1).astype(np.int64)
        bounds = np.append(np.arange(0, len(order), LEAF), len(order))
        level = self._level(bounds, self.bits, self.sizes, self.sizes, ones, self.group, self.group)
        self.levels = [level]
        while len(level["from"]) > 1:
            bounds = np.append(np.arange(0, len(level["from"]), FAN), len(level["from"]))
            level = self._level(bounds, level["or"], level["low"], level["high"], level["ones"], level["one"], level["other"])
            self.levels.append(level)

    @staticmethod
    def _level(bounds, bits, low, high, ones, one, other):
        at = bounds[:-1]
        return {
            "from": at, "to": bounds[1:], "or": np.bitwise_or.reduceat(bits, at, axis=0), "low": np.minimum.reduceat(low, at), "high": np.maximum.reduceat(high, at),
            # the fewest bits of a member; least and largest component below
            "ones": np.minimum.reduceat(ones, at), "one": np.minimum.reduceat(one, at), "other": np.maximum.reduceat(other, at),
        }

    def pairs(self, other: SignatureTree) -> list[tuple[np.ndarray, np.ndarray]]:
        """Positions of member pairs that may link, by dual traversal (of one tree with itself, each pair once)."""
        self_join, found = self is other, []
        todo = [(len(self.levels) - 1, 0, len(other.levels) - 1, 0)]
        while todo:
            la, a, lb, b = todo.pop()
            A, B = self.levels[la], other.levels[lb]
            if not (self_join and la == lb and a == b):
                if A["one"][a] == A["other"][a] == B["one"][b] == B["other"][b]:
                    continue
                if self.t[1] * A["high"][a] < self.t[0] * B["low"][b] or self.t[1] * B["high"][b] < self.t[0] * A["low"][a]:
                    continue
                shared = int(np.bitwise_count(A["or"][a] & B["or"][b]).sum())
                lacks_a, lacks_b = max(0, int(A["ones"][a]) - shared), max(0, int(B["ones"][b]) - shared)
                most = min(A["high"][a] - lacks_a, B["high"][b] - lacks_b)
                if most < least_overlap(A["low"][a], B["low"][b], self.t):
                    continue
            elif A["one"][a] == A["other"][a]:
                continue
            if la == 0 and lb == 0:
                found.append(self._leaves(other, A["from"][a], A["to"][a], B["from"][b], B["to"][b], self_join and a == b))
            elif self_join and la == lb and a == b:
                kids = range(A["from"][a], A["to"][a])
                todo += [(la - 1, x, la - 1, y) for x in kids for y in kids if x <= y]
            elif la >= lb:
                todo += [(la - 1, x, lb, b) for x in range(A["from"][a], A["to"][a])]
            else:
                todo += [(la, a, lb - 1, y) for y in range(B["from"][b], B["to"][b])]
        return [x for x in found if len(x[0])]

    def _leaves(self, other, a0, a1, b0, b1, same):
        n, m = self.sizes[a0:a1, None], other.sizes[None, b0:b1]
        x, y = self.bits[a0:a1, None, :], other.bits[None, b0:b1, :]
        lacks = np.bitwise_count(x & ~y).sum(axis=2), np.bitwise_count(y & ~x).sum(axis=2)
        ok = (np.minimum(n - lacks[0], m - lacks[1]) >= least_overlap(n, m, self.t)) & (self.group[a0:a1, None] != other.group[None, b0:b1])
        if same:
            ok &= np.triu(np.ones(ok.shape, dtype=bool), 1)
        i, j = np.nonzero(ok)
        return self.order[a0 + i], other.order[b0 + j]


def few_pairs(rows: dict[str, list], t: Threshold = THRESHOLD) -> tuple[np.ndarray, np.ndarray]:
    """Candidate pairs of a bucket that is a single leaf, by the same bounds on whole integers."""
    width = min(map(len, rows["bits"]))
    bits = [int.from_bytes(narrowed(x, 8 * width).tobytes() if len(x) > width else x, "little") for x in rows["bits"]]
    rep, n, group, guest, block = (rows[c] for c in ("rep", "n", "component", "guest", "block"))
    blocks, a, b = len(set(block)), [], []
    for i in range(len(rep)):
        for j in range(i + 1, len(rep)):
            if group[i] == group[j] or (guest[i] and guest[j]) or (blocks > 1 and block[i] == block[j]):
                continue
            if t[1] * min(n[i], n[j]) < t[0] * max(n[i], n[j]):
                continue
            most = min(n[i] - (bits[i] & ~bits[j]).bit_count(), n[j] - (bits[j] & ~bits[i]).bit_count())
            if most >= -(-(t[0] * (n[i] + n[j])) // sum(t)):
                a.append(rep[i])
                b.append(rep[j])
    return np.array(a, dtype=np.int64), np.array(b, dtype=np.int64)


def bucket_pairs(rows: dict[str, list], t: Threshold = THRESHOLD) -> tuple[np.ndarray, np.ndarray]:
    """Candidate pairs of one bucket: ``home`` with ``home``, and with ``guest`` (the next size band);
    in a pair of blocks, members of block x with those of block y."""
    if len(rows["rep"]) <= LEAF:
        return few_pairs(rows, t)
    ids, sizes, group = (np.array(rows[c], dtype=np.int64) for c in ("rep", "n", "component"))
    guest, block = np.array(rows["guest"], dtype=bool), np.array(rows["block"])
    width = min(8 * min(map(len, rows["bits"])), MAX_BITS)
    bits = np.stack([narrowed(x, width) for x in rows["bits"]])
    out_a, out_b = [], []

    def join(x: np.ndarray, y: np.ndarray | None) -> None:
        if not len(x) or (y is not None and not len(y)):
            return
        tree = SignatureTree(bits[x], sizes[x], group[x], t)
        for i, j in tree.pairs(tree if y is None else SignatureTree(bits[y], sizes[y], group[y], t)):
            out_a.append(ids[x[i]])
            out_b.append(ids[(x if y is None else y)[j]])

    blocks = sorted(set(block.tolist()))
    if len(blocks) == 1:
        join(np.flatnonzero(~guest), None)
        join(np.flatnonzero(~guest), np.flatnonzero(guest))
    else:
        first, second = (np.flatnonzero(block == b) for b in blocks[:2])
        h = [(x[~guest[x]], x[guest[x]]) for x in (first, second)]
        join(h[0][0], h[1][0])
        join(h[0][0], h[1][1])
        join(h[1][0], h[0][1])
    if not out_a:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    return np.concatenate(out_a), np.concatenate(out_b)


def tree_pairs(members: DataFrame, bits: DataFrame, t: Threshold = THRESHOLD) -> DataFrame:
    """Candidate pairs (a, b) between components from (token, rep, n, component) and (rep, bits)."""
    place = F.log(F.col("n").cast("double")) / F.lit(float(np.log(t[1] / t[0])))
    dealt = members.withColumn("home", F.floor(place).cast("int"))
    # a partner of at least the threshold of the size is at home in one of these bands
    dealt = dealt.withColumn("band", F.explode(F.sequence(F.floor(place - 1 - 1e-9).cast("int"), F.col("home")))).withColumn("guest", F.col("band") < F.col("home"))
    # Buckets with the same least member are one: near copies share most tokens, and each member goes there once.
    hubs = dealt.groupBy("token", "band").agg(F.min("rep").alias("hub"), F.min("component").alias("lo"), F.max("component").alias("hi"), F.min("guest").alias("no_home"))
    hubs = hubs.where((F.col("lo") != F.col("hi")) & ~F.col("no_home")).select("token", "band", "hub")
    dealt = common.stored(dealt.join(hubs, ["token", "band"]).select("hub", "band", "rep", "n", "component", "guest").distinct(), "dealt-members")
    sizes = dealt.groupBy("hub", "band").agg(F.ceil(F.count(F.lit(1)) / BLOCK).cast("int").alias("blocks"))
    dealt = dealt.join(sizes, ["hub", "band"])
    dealt = dealt.join(bits, "rep")
    own = F.pmod(F.xxhash64("rep"), F.col("blocks")).cast("int")
    dealt = dealt.withColumn("block", own).withColumn("with", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    dealt = dealt.withColumn("x", F.least("block", "with")).withColumn("y", F.greatest("block", "with"))

    def run(batches):
        names = ["rep", "n", "component", "bits", "guest", "block"]
        held, key = {c: [] for c in names}, None

        def close():
            a, b = bucket_pairs(held, t) if len(held["rep"]) > 1 else (np.zeros(0, np.int64),) * 2
            return pa.RecordBatch.from_arrays([pa.array(np.minimum(a, b)), pa.array(np.maximum(a, b))], ["a", "b"])

        for batch in batches:
            for this in zip(*(batch.column(c).to_pylist() for c in ["hub", "band", "x", "y", *names]), strict=True):
                if this[:4] != key:
                    if key:
                        yield close()
                    held, key = {c: [] for c in names}, this[:4]
                for c, v in zip(names, this[4:], strict=True):
                    held[c].append(v)
        if key:
            yield close()

    keys = ["hub", "band", "x", "y"]
    dealt = dealt.repartition(*keys).sortWithinPartitions(*keys)
    return dealt.select(*keys, "rep", "n", "component", "bits", "guest", "block").mapInArrow(run, "a bigint, b bigint").distinct()


def likely(pairs: DataFrame, reps: DataFrame, t: Threshold = THRESHOLD) -> DataFrame:
    """Pairs (a, b) that the bitmaps leave possible."""
    side = reps.select("doc_id", "n", "bits")
    both = pairs.join(side.select(F.col("doc_id").alias("a"), F.col("n").alias("na"), F.col("bits").alias("xa")), "a")
    both = both.join(side.select(F.col("doc_id").alias("b"), F.col("n").alias("nb"), F.col("bits").alias("xb")), "b")
    both = both.where(t[1] * F.least("na", "nb") >= t[0] * F.greatest("na", "nb"))

    def run(batches):
        for batch in batches:
            keep = []
            for n, m, x, y in zip(*(batch.column(c).to_pylist() for c in ("na", "nb", "xa", "xb")), strict=True):
                width = 8 * min(len(x), len(y))
                x, y = narrowed(x, width), narrowed(y, width)
                most = min(n - int(np.bitwise_count(x & ~y).sum()), m - int(np.bitwise_count(y & ~x).sum()))
                keep.append(most >= least_overlap(n, m, t))
            yield batch.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return both.mapInArrow(run, "a bigint, b bigint")


def labelled(docs: DataFrame, k: int = 3, rounds: int = 2, t: Threshold = THRESHOLD) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(set features of every row, the class of every row with a set, the component of every linked doc_id)."""
    made = common.stored(features(docs, k, frequent_tokens(docs, k), t), "set-features")
    filled = made.where("n > 0")
    # a class may hold a third of all rows: its rows are dealt to groups, of which only the least doc_ids meet
    keys = ["n", "d1", "d2"]
    dealt = filled.select("doc_id", *keys, F.pmod(F.xxhash64("doc_id"), F.lit(SALTS)).cast("int").alias("salt"))
    least = dealt.groupBy(*keys, "salt").agg(F.min("doc_id").alias("rep"))
    classes = least.withColumn("rep", F.min("rep").over(Window.partitionBy(*keys)))
    member = common.stored(dealt.join(classes, [*keys, "salt"]).select("doc_id", "rep", *keys), "set-classes")
    same = member.where("doc_id <> rep").select(F.col("rep").alias("u"), F.col("doc_id").alias("v"))
    # prefixes and bitmaps are wide: they are read for one row of a class, once
    reps = filled.join(member.where("doc_id = rep").select("doc_id", *keys).distinct(), ["doc_id", *keys])
    reps = common.stored(reps.dropDuplicates(["doc_id", *keys]).select("doc_id", "n", "bits", "prefix"), "class-sets")
    tokens = prefix_tokens(reps)
    shared_tokens = common.stored(tokens.groupBy("token").agg(F.count(F.lit(1)).alias("c")).where("c > 1"), "shared-tokens")
    met = common.stored(common.spread_join(tokens, shared_tokens, ["token"], "rep"), "met-tokens")
    # the smallest partner has the threshold of the tokens
    enough = met.groupBy("rep").agg(F.count(F.lit(1)).alias("c"), F.first("n").alias("n")).where(F.col("c") >= 1 + F.floor(F.ceil(F.col("n") * t[0] / t[1]) / 20)).select("rep")
    all_met, met = met, common.stored(met.join(enough, "rep"), "met-members")
    common.forget(shared_tokens)
    common.forget(all_met)
    edges = common.stored(same.distinct(), "equal-sets")
    label = None
    for r in range(rounds):
        rows = met.withColumn("component", F.col("rep")) if label is None else met.join(label, met.rep == label.id, "left").select("token", "rep", "n", F.coalesce("component", "rep").alias("component"))
        pick = F.min if r % 2 == 0 else F.max
        hubs = rows.groupBy("token").agg(pick(F.struct("n", "rep", "component")).alias("hub"), F.min("component").alias("lo"), F.max("component").alias("hi"), F.count(F.lit(1)).alias("c")).where("lo <> hi")
        hubs = common.stored(hubs, "token-hubs")
        star = common.spread_join(rows, hubs, ["token"], "rep").where((F.col("component") != F.col("hub.component")) & (t[1] * F.least("n", "hub.n") >= t[0] * F.greatest("n", "hub.n")))
        star = star.select(F.col("hub.rep").alias("a"), F.col("rep").alias("b")).distinct()
        near = common.stored(likely(star, reps, t), "star-pairs")
        found = verified(docs, near, k, t=t).select(F.col("a").alias("u"), F.col("b").alias("v"))
        edges = common.stored(edges.unionByName(found), "links")
        label = common.stored(connected_components(edges), "components")
        common.forget(hubs)
        common.forget(near)
    rows = met.join(label, met.rep == label.id, "left").select("token", "rep", "n", F.coalesce("component", "rep").alias("component"))
    mixed = rows.groupBy("token").agg(F.min("component").alias("lo"), F.max("component").alias("hi")).where("lo <> hi").select("token")
    pairs = common.stored(tree_pairs(rows.join(mixed, "token"), reps.select(F.col("doc_id").alias("rep"), "bits"), t), "tree-pairs")
    found = common.stored(verified(docs, pairs, k, t=t).select(F.col("a").alias("u"), F.col("b").alias("v")), "tree-links")
    if found.limit(1).count():
        label = common.stored(connected_components(edges.unionByName(found)), "components")
    return made, member, label


def join_components(docs: DataFrame, k: int = 3, rounds: int = 2, t: Threshold = THRESHOLD) -> DataFrame:
    """Per document: doc_id, n_shingles and component_id, the smallest doc_id reachable by links."""
    made, _, label = labelled(docs, k, rounds, t)
    out = made.select("doc_id", F.col("n").alias("n_shingles")).join(label.withColumnRenamed("id", "doc_id"), "doc_id", "left")
    return out.select("doc_id", "n_shingles", F.coalesce("component", "doc_id").alias("component_id"))


def shared_counts(x: list[np.ndarray], y: list[np.ndarray]) -> np.ndarray:
    """Sizes of the intersections of each of ``x`` with each of ``y`` (sorted sets)."""
    out = np.zeros((len(x), len(y)), dtype=np.int64)
    both = np.intersect1d(np.concatenate(x), np.concatenate(y)) if x and y else np.zeros(0, np.uint64)
    if not len(both):
        return out
    sides = []
    for sets in (x, y):
        row, token = np.repeat(np.arange(len(sets)), [len(s) for s in sets]), np.concatenate(sets)
        at = np.minimum(np.searchsorted(both, token), len(both) - 1)
        there = both[at] == token
        order = np.argsort(at[there], kind="stable")
        sides.append((row[there][order], at[there][order]))
    for first in range(0, len(both), COLUMNS):
        wide, made = min(COLUMNS, len(both) - first), []
        for sets, (row, at) in zip((x, y), sides, strict=True):
            low, high = np.searchsorted(at, [first, first + wide])
            m = np.zeros((len(sets), wide), dtype=np.float32)
            m[row[low:high], at[low:high] - first] = 1
            made.append(m)
        out += (made[0] @ made[1].T).astype(np.int64)
    return out


def block_links(blocks: list[int], sets: list[np.ndarray], t: Threshold) -> tuple[np.ndarray, np.ndarray]:
    """Places (i, j) of the sets that link: of one block each pair once, of two blocks those across."""
    names = sorted(set(blocks))
    x = [i for i, b in enumerate(blocks) if b == names[0]]
    y = x if len(names) == 1 else [i for i, b in enumerate(blocks) if b == names[1]]
    both = shared_counts([sets[i] for i in x], [sets[i] for i in y])
    n, m = (np.array([len(sets[i]) for i in side], dtype=np.int64) for side in (x, y))
    ok = (both > 0) & (t[1] * both >= t[0] * (n[:, None] + m[None, :] - both))
    if x is y:
        ok &= np.triu(np.ones(ok.shape, dtype=bool), 1)
    i, j = np.nonzero(ok)
    return np.array(x, dtype=np.int64)[i], np.array(y, dtype=np.int64)[j]


def class_links(docs: DataFrame, member: DataFrame, label: DataFrame, k: int, t: Threshold, sums: bool) -> DataFrame:
    """Links between classes (rep, d1), every two of a component compared on their whole sets: all pairs
    (a, da, b, db), or with ``sums`` (rep, d1, weight), parts of the number of doc_ids in the classes that link with one."""
    sizes = member.groupBy("rep", "n", "d1", "d2").agg(F.countDistinct("doc_id").alias("weight"))
    reps = sizes.join(label, sizes.rep == label.id).select("rep", "n", "d1", "d2", "weight", "component")
    groups = reps.groupBy("component").agg(F.count(F.lit(1)).alias("c"), F.sum("n").alias("tokens")).where("c > 1")
    blocks = F.ceil(F.greatest(F.col("c") / LINK_BLOCK, F.col("tokens") / LINK_TOKENS)).cast("int")
    dealt = common.stored(reps.join(groups.select("component", blocks.alias("blocks")), "component").drop("n"), "link-classes")
    texts = docs.select(F.col("doc_id").cast("long").alias("rep"), F.col("text").cast("string").alias("text"))
    texts = texts.join(common.small(dealt.select("rep").distinct()), "rep")

    def made(batches):
        for part in common.pieces(batches):
            found = shingles.shingle_sets(common.texts_of(part.column("text")), k)
            marks = [shingles.digest(x) for x in found]
            yield pa.RecordBatch.from_arrays([part.column("rep"), pa.array([x[0] for x in marks], pa.int64()), pa.array([x[1] for x in marks], pa.int64()), pa.array([x.tobytes() for x in found], pa.binary())], ["rep", "d1", "d2", "tokens"])

    rows = texts.mapInArrow(made, "rep bigint, d1 bigint, d2 bigint, tokens binary").join(common.small(dealt), ["rep", "d1", "d2"])
    rows = rows.withColumn("block", F.pmod(F.xxhash64("rep", "d1"), F.col("blocks")).cast("int"))
    rows = rows.withColumn("with", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    rows = rows.withColumn("x", F.least("block", "with")).withColumn("y", F.greatest("block", "with"))
    keys, names = ["component", "x", "y"], ["rep", "d1", "weight", "block", "tokens"]

    def run(batches):
        held, key = [], None

        def close():
            reps, marks, weight = (np.array([x[c] for x in held], dtype=np.int64) for c in range(3))
            i = j = np.zeros(0, np.int64)
            if key[1] == key[2] or len({x[3] for x in held}) == 2:
                i, j = block_links([x[3] for x in held], [np.frombuffer(x[4], dtype=np.uint64) for x in held], t)
            if not sums:
                return pa.RecordBatch.from_arrays([pa.array(x) for x in (reps[i], marks[i], reps[j], marks[j])], ["a", "da", "b", "db"])
            total = np.zeros(len(held), dtype=np.int64)
            np.add.at(total, i, weight[j])
            np.add.at(total, j, weight[i])
            some = np.flatnonzero(total)
            return pa.RecordBatch.from_arrays([pa.array(x[some]) for x in (reps, marks, total)], ["rep", "d1", "weight"])

        for batch in batches:
            for this in zip(*(batch.column(c).to_pylist() for c in [*keys, *names]), strict=True):
                if this[:3] != key:
                    if key:
                        yield close()
                    held, key = [], this[:3]
                if not held or held[-1][:2] != this[3:5]:  # repeated rows are one
                    held.append(this[3:])
        if key:
            yield close()

    rows = rows.select(*keys, *names).repartition(*keys).sortWithinPartitions(*keys, "rep", "d1")
    return rows.mapInArrow(run, "rep bigint, d1 bigint, weight bigint" if sums else "a bigint, da bigint, b bigint, db bigint")


def linked_pairs(docs: DataFrame, k: int = 3, t: Threshold = THRESHOLD) -> DataFrame:
    """Every pair (a, b), a < b, of doc_ids that link. As many rows as links: they grow with the square of a group."""
    _, member, label = labelled(docs, k, t=t)
    return _document_pairs(member, class_links(docs, member, label, k, t, sums=False))


def _document_pairs(member: DataFrame, pairs: DataFrame) -> DataFrame:
    """(a, b), a < b: doc_ids of one class, and of two classes that link."""
    of = member.select("rep", "d1", "doc_id").distinct()
    left, right = (of.select(F.col("rep").alias(x), F.col("d1").alias(f"d{x}"), F.col("doc_id").alias(f"doc_{x}")) for x in "ab")
    across = pairs.join(left, ["a", "da"]).join(right, ["b", "db"])
    within = left.join(right.select(F.col("b").alias("a"), F.col("db").alias("da"), "doc_b"), ["a", "da"])
    both = across.select("doc_a", "doc_b").unionByName(within.select("doc_a", "doc_b")).where("doc_a <> doc_b")
    return both.select(F.least("doc_a", "doc_b").alias("a"), F.greatest("doc_a", "doc_b").alias("b")).distinct()


def join_links(docs: DataFrame, k: int = 3, t: Threshold = THRESHOLD) -> DataFrame:
    """Per document: doc_id, n_shingles, component_id and n_links, the number of other doc_ids that link with
    it, those of equal sets included. Numbers are summed by class, so no pair is a row, except in
    components with a doc_id of several sets, whose pairs are made and counted once."""
    made, member, label = labelled(docs, k, t=t)
    equal = member.groupBy("rep", "d1").agg((F.countDistinct("doc_id") - 1).alias("weight")).where("weight > 0")
    sums = equal.unionByName(class_links(docs, member, label, k, t, sums=True)).groupBy("rep", "d1").agg(F.sum("weight").alias("n_links"))
    links = member.select("doc_id", "rep", "d1").distinct().join(sums, ["rep", "d1"]).select("doc_id", "n_links")
    several = member.select("doc_id", "rep", "d1").distinct().groupBy("doc_id").count().where("count > 1")
    mixed = common.stored(label.join(several, label.id == several.doc_id).select("component").distinct(), "mixed-components")
    if mixed.limit(1).count():
        inside = common.stored(label.join(common.small(mixed), "component").select("id", "component"), "mixed-ids")
        some = member.join(common.small(inside.select(F.col("id").alias("doc_id"))), "doc_id")
        pairs = common.stored(_document_pairs(some, class_links(docs, some, inside, k, t, sums=False)), "mixed-pairs")
        each = pairs.select(F.col("a").alias("doc_id")).unionByName(pairs.select(F.col("b").alias("doc_id"))).groupBy("doc_id").agg(F.count(F.lit(1)).alias("n_links"))
        links = links.join(inside.select(F.col("id").alias("doc_id")), "doc_id", "left_anti").unionByName(each)
    out = made.select("doc_id", F.col("n").alias("n_shingles")).join(label.withColumnRenamed("id", "doc_id"), "doc_id", "left").join(links, "doc_id", "left")
    return out.select("doc_id", "n_shingles", F.coalesce("component", "doc_id").alias("component_id"), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"))


def keep_one(docs: DataFrame, k: int = 3, t: Threshold = THRESHOLD) -> DataFrame:
    """One document of each component stays: the one with the smallest doc_id (of equal rows, one). Rows without a doc_id stay."""
    gone = common.stored(join_components(docs, k, t=t).where("component_id <> doc_id").select(F.col("doc_id").alias("gone")).distinct(), "near-copies")
    rows = common.apart(docs, id=F.col("doc_id").cast("long"), text=F.col("text").cast("string"))
    left = rows.join(common.small(gone), F.col("id") == F.col("gone"), "left_anti")
    again = common.stored(docs.groupBy(F.col("doc_id").cast("long").alias("again")).count().where("count > 1 and again is not null").select("again"), "repeated-ids")
    again = common.small(again)
    once = left.join(again, F.col("id") == F.col("again"), "left_anti")
    twice = left.join(again, F.col("id") == F.col("again"), "left_semi").groupBy("id", "text").agg(F.first("own").alias("own"))
    return common.together(once.select("own").unionByName(twice.select("own")), docs)
