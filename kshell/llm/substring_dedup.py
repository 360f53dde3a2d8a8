"""Removal of long repeated word spans over a compacted de Bruijn graph.

Each text is cut into overlapping ``k``-word nodes chosen from its content alone (the smallest
hash of every ``window - k + 1`` consecutive k-mers), so that each window of ``window`` words holds a
node and equal windows hold equal ones. An edge is the text from one node to the next (or
from the text's begin, or to its end) under a hash of all its words. Nodes that occur twice or
more are joined back to their places. Where a repeated node has one edge in and one edge out
over all its places, the path through it does not branch and is compacted: a window that
lies on edges joined by such nodes alone occurs at each place of any of them (node and edges together are
128 bits of hash). Windows without a repeated node occur once. All others, those near branches, are settled by
their own hashes of 96 bits, counted over the corpus; those that occur twice or more are joined back to their source
coordinates, and as one passage can stand in a third of all texts, the places of such are dealt to many tasks.

Words are runs of characters other than U+0020 and U+0009-000D, taken unchanged. A word is removed
if a window that covers it also starts anywhere else; windows are judged on the input. Cases:
null texts have no words; texts shorter than a window lose nothing; rows with equal doc_id are
told apart by their texts, equal rows count as repeats of each other; rows without doc_id are like
others; empty tables give no rows; extra columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kshell.llm import common, shingles

WINDOW = 35
NODE = 10
BASE = 0x9E3779B97F4A7C15
#: Base of the second hash of windows.
SECOND = 0xD1342543DE82EF95


_power_cache: dict[int, np.ndarray] = {}


def _powers(base: int, n: int) -> np.ndarray:
    """base**0 .. base**n modulo 2**64."""
    if len(_power_cache.get(base, ())) <= n:
        out = np.full(max(n + 1, 1 << 16), base, dtype=np.uint64)
        out[0] = 1
        _power_cache[base] = np.multiply.accumulate(out)
    return _power_cache[base][: n + 1]


class Prefix:
    """Polynomial hashes of any span of a word-hash array, modulo 2**64, finalised; equal spans
    have equal hashes wherever they stand."""

    def __init__(self, words: np.ndarray, base: int = BASE):
        n = len(words)
        self.acc = np.zeros(n + 1, dtype=np.uint64)
        np.cumsum(words * _powers(base, n)[:n], dtype=np.uint64, out=self.acc[1:])
        self.back = _powers(pow(base, -1, 1 << 64), n)

    def span(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        x = (self.acc[b] - self.acc[a]) * self.back[a]
        return shingles.mixed(x + (b - a).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))


def sliding_least(x: np.ndarray, w: int) -> np.ndarray:
    """Place of the smallest of each ``w`` consecutive 64-bit hashes by their upper bits, the rightmost of equals."""
    n = len(x) - w + 1
    if n <= 0:
        return np.zeros(0, dtype=np.int64)
    low = np.uint64((1 << len(x).bit_length()) - 1)
    best = (x & ~low) | (low - np.arange(len(x), dtype=np.uint64))
    reach = 1
    while reach < w:
        step = min(reach, w - reach)
        best = np.minimum(best[: len(best) - step], best[step:])
        reach += step
    return (low - (best & low)).astype(np.int64)


class Texts:
    """Word hashes of a batch's texts, one after another, and the node of each window."""

    def __init__(self, texts: pa.Array, window: int, k: int):
        self.words, self.offsets = shingles.word_hashes(texts, lower=False)
        self.window, self.k = window, k
        self.chosen = sliding_least(shingles.gram_hashes(self.words, k), window - k + 1)
        self.prefix = Prefix(self.words)

    def windows(self, row: int) -> np.ndarray:
        """The nodes of the row's windows, as places in the row."""
        a, b = int(self.offsets[row]), int(self.offsets[row + 1])
        return self.chosen[a : max(a, b - self.window + 1)] - a

    def graph(self) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(row, place in the row, node hash, hash of the edges in and out) of all nodes."""
        sizes = np.diff(self.offsets)
        begin, end = self.offsets[:-1], self.offsets[1:]
        counts = np.maximum(sizes - self.window + 1, 0)
        at = np.unique(common.ragged_gather(begin, counts, self.chosen)) if counts.any() else np.zeros(0, np.int64)
        if not len(at):
            none = np.zeros(0, np.uint64)
            return at, at, none, none
        row = np.searchsorted(self.offsets, at, "right") - 1
        first, last = np.ones(len(at), dtype=bool), np.ones(len(at), dtype=bool)
        first[1:] = last[:-1] = row[1:] != row[:-1]
        before = np.where(first, begin[row], np.concatenate([[0], at[:-1]]))
        after = np.where(last, end[row], np.concatenate([at[1:], [0]]) + self.k)
        span = self.prefix.span
        # the text's begin and end are part of the first and last edge
        into = span(before, at + self.k) ^ np.where(first, np.uint64(0x5851F42D4C957F2D), np.uint64(0))
        out = span(at, after) ^ np.where(last, np.uint64(0x14057B7EF767814F), np.uint64(0))
        return row, at - begin[row], span(at, at + self.k), shingles.mixed(into * np.uint64(BASE) + out)


def settle(n: int, chosen: np.ndarray, at: np.ndarray, repeated: np.ndarray, straight: np.ndarray, window: int, k: int) -> tuple[np.ndarray, np.ndarray]:
    """(windows known to be repeated, windows to be looked up) of a text of ``n`` words with
    nodes ``at``, of which some are repeated and, of these, some don't branch (are straight)."""
    starts = np.arange(n - window + 1)
    # Equal windows have equal chosen nodes: where that one occurs once, so does the window.
    open_ = repeated[np.searchsorted(at, chosen)]
    # A window lies on the edges around the nodes within it; if none of these branches, its whole
    # text stands at each of their places.
    first, last = np.searchsorted(at, starts, "left"), np.searchsorted(at, starts + window - k, "right")
    acc = np.concatenate([[0], np.cumsum(~straight)])
    sure = open_ & (acc[last] == acc[first])
    return sure, open_ & ~sure


def _covered(n: int, starts: np.ndarray, window: int) -> np.ndarray:
    marks = np.zeros(n + 1, dtype=np.int64)
    np.add.at(marks, starts, 1)
    np.add.at(marks, starts + window, -1)
    return np.cumsum(marks[:-1]) > 0


def _ranges(mask: np.ndarray) -> np.ndarray:
    """Bounds of the runs of True."""
    return np.flatnonzero(np.diff(np.concatenate([[False], mask, [False]]).astype(np.int8)))


def _list(values: list[np.ndarray]) -> pa.ListArray:
    ends = np.cumsum([0, *map(len, values)]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(values).astype(np.int64) if values else np.zeros(0, np.int64)))


def kept_words(text: str, drop: np.ndarray) -> str:
    """The words outside the ranges whose bounds are in ``drop``, joined by one space."""
    words = text.replace("\t", " ").replace("\n", " ").replace("\x0b", " ").replace("\x0c", " ").replace("\r", " ").split(" ")
    words = [w for w in words if w]
    out, at = [], 0
    for a, b in zip(drop[::2].tolist(), drop[1::2].tolist(), strict=True):
        out += words[at:a]
        at = b
    return " ".join(out + words[at:])


def graph_nodes(docs: DataFrame, window: int = WINDOW, k: int = NODE, places: bool = True) -> DataFrame:
    """The de Bruijn nodes: (node, key, row, at) or, without places, (node, edges)."""
    schema = "node bigint, key bigint, row int, at int" if places else "node bigint, edges bigint"

    def run(batches):
        for part in common.pieces(batches):
            row, at, node, edges = Texts(common.texts_of(part.column("text")), window, k).graph()
            node = pa.array(node.view(np.int64))
            if places:
                row = pa.array(row)
                yield pa.RecordBatch.from_arrays([node, part.column("key").take(row), part.column("row").take(row), pa.array(at.astype(np.int32))], ["node", "key", "row", "at"])
            else:
                yield pa.RecordBatch.from_arrays([node, pa.array(edges.view(np.int64))], ["node", "edges"])

    return docs.mapInArrow(run, schema)


def repeated_spans(docs: DataFrame, window: int = WINDOW, k: int = NODE) -> DataFrame:
    """(doc_id, text, n_words, sure, hit): each document with the bounds of its word ranges that are known to be repeated, and
    the starts of other windows that are (``drops`` puts both together)."""
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    # a row goes by hashes of doc_id and text, 96 bits in all
    docs = docs.select("doc_id", F.xxhash64("doc_id", "text").alias("key"), F.hash("text").alias("row"), "text")
    # Compaction: a repeated node with the same edges in and out at all its places doesn't branch.
    nodes = graph_nodes(docs, window, k, places=False).groupBy("node").agg(F.count(F.lit(1)).alias("c"), F.min("edges").alias("e0"), F.max("edges").alias("e1"))
    nodes = common.stored(nodes.where("c > 1").select("node", "c", (F.col("e0") == F.col("e1")).alias("straight")), "repeated-nodes")
    marked = common.spread_join(graph_nodes(docs, window, k), nodes, ["node"], "key").select("key", "row", F.struct("at", "straight").alias("p"))
    marked = marked.groupBy("key", "row").agg(F.array_sort(F.collect_set("p")).alias("p")).select("key", "row", F.col("p.at").alias("at"), F.col("p.straight").alias("straight"))

    def run(batches):
        for part in common.pieces(batches):
            texts = Texts(common.texts_of(part.column("text")), window, k)
            sizes = np.diff(texts.offsets)
            none = np.zeros(0, np.int64)
            sure_ranges, asked, hashes, more = ([none] * len(sizes) for _ in range(4))
            second = None
            known = part.column("at")
            for i in np.flatnonzero((sizes >= window) & known.is_valid().to_numpy(zero_copy_only=False)).tolist():
                chosen = texts.windows(i)
                at = np.unique(chosen)
                repeated, straight = np.zeros(len(at), dtype=bool), np.zeros(len(at), dtype=bool)
                found = np.searchsorted(at, known[i].values.to_numpy())
                repeated[found], straight[found] = True, part.column("straight")[i].values.to_numpy(zero_copy_only=False)
                sure, ask = settle(int(sizes[i]), chosen, at, repeated, straight, window, k)
                sure_ranges[i] = _ranges(_covered(int(sizes[i]), np.flatnonzero(sure), window))
                asked[i] = np.flatnonzero(ask)
                where = asked[i] + texts.offsets[i]
                hashes[i] = texts.prefix.span(where, where + window).view(np.int64)
                if len(where):
                    second = second or Prefix(texts.words, SECOND)
                    more[i] = (second.span(where, where + window) >> np.uint64(33)).astype(np.int64)
            todo = [len(x) > 0 for x in asked]
            yield pa.RecordBatch.from_arrays(
                [*(part.column(c) for c in ("doc_id", "key", "row", "text")), pa.array(sizes, pa.int64()), _list(sure_ranges), _list(asked), _list(hashes), _list(more), pa.array(todo)],
                ["doc_id", "key", "row", "text", "n_words", "sure", "asked", "hashes", "more", "todo"],
            )

    joined = docs.join(marked, ["key", "row"], "left").select("doc_id", "key", "row", "text", "at", "straight")
    state = "doc_id bigint, key bigint, row int, text string, n_words bigint, sure array<bigint>, asked array<bigint>, hashes array<bigint>, more array<bigint>, todo boolean"
    settled = common.stored(joined.mapInArrow(run, state), "settled-windows")
    common.forget(nodes)
    open_ = settled.where("todo")
    asked = open_.select("key", "row", F.explode(F.arrays_zip("asked", "hashes", "more")).alias("w"))
    asked = asked.select("key", "row", F.col("w.asked").cast("int").alias("at"), F.col("w.hashes").alias("hash"), F.col("w.more").cast("int").alias("more"))
    again = common.stored(asked.groupBy("hash", "more").agg(F.count(F.lit(1)).alias("c")).where("c > 1"), "repeated-windows")
    hits = common.stored(common.spread_join(asked, again, ["hash", "more"], "key").groupBy("key", "row").agg(F.collect_set("at").alias("hit")), "window-hits")
    common.forget(again)
    columns = ["doc_id", "text", "n_words", "sure", "hit"]
    done = settled.where("not todo").select("doc_id", "text", "n_words", "sure", F.lit(None).cast("array<int>").alias("hit"))
    rest = open_.select("doc_id", "key", "row", "text", "n_words", "sure").join(common.small(hits, 8 * F.size("hit")), ["key", "row"], "left")
    return done.unionByName(rest.select(*columns))


def drops(n: int, sure: list[int], hit: list[int] | None, window: int) -> np.ndarray:
    """Bounds of the word ranges to remove of a text of ``n`` words."""
    mask = np.zeros(n, dtype=bool)
    for a, b in zip(sure[::2], sure[1::2], strict=True):
        mask[a:b] = True
    if hit:
        mask |= _covered(n, np.array(hit, dtype=np.int64), window)
    return _ranges(mask)


def remove_repeats(docs: DataFrame, window: int = WINDOW, k: int = NODE) -> DataFrame:
    """Per document: doc_id, n_words, n_removed, kept (its text without the repeated spans)."""

    def run(batches):
        for batch in common.pieces(batches):
            gone = [drops(n, sure, hit, window) for n, sure, hit in zip(*(batch.column(c).to_pylist() for c in ("n_words", "sure", "hit")), strict=True)]
            removed = [int((d[1::2] - d[::2]).sum()) for d in gone]
            kept = [kept_words(t or "", d) for t, d in zip(batch.column("text").to_pylist(), gone, strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("n_words"), pa.array(removed, pa.int64()), pa.array(kept, pa.string())], ["doc_id", "n_words", "n_removed", "kept"])

    with common.shuffles_freed(docs.sparkSession):
        spans = repeated_spans(docs, window, k)
    return spans.mapInArrow(run, "doc_id bigint, n_words bigint, n_removed bigint, kept string")
