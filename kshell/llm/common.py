"""Pieces that several training-data operators share: shared-folder tables, size-checked
broadcasts, and word-at-a-time vectorised tokenisation."""

from __future__ import annotations

import contextlib
import ctypes
import itertools
import os
import zlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from kshell.plans.rounds import delete_path, forget, kept, scratch, shared_dir  # noqa: F401  common.* is what the operators use

#: A side is broadcast only when it was counted and has at most this many rows, and bytes where rows have no fixed size.
BROADCAST_ROWS = 200_000
BROADCAST_BYTES = 32_000_000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def stored(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: cuts lineage, survives lost executors."""
    return kept(df, name)


@contextlib.contextmanager
def shuffles_freed(spark: SparkSession):
    """Queries run meanwhile delete their shuffle files as they end; else these stay until the driver happens to collect its garbage."""
    key = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(key, None)
    spark.conf.set(key, "true")
    try:
        yield
    finally:
        spark.conf.unset(key) if before is None else spark.conf.set(key, before)


def small(df: DataFrame, weight: Column | None = None, rows: int = BROADCAST_ROWS, size: int = BROADCAST_BYTES) -> DataFrame:
    """``df`` with a broadcast hint if it is counted to hold at most ``rows`` rows and, with ``weight`` (the bytes of a row
    whose columns have no fixed size), ``size`` bytes; else unchanged.

    ``df`` must be cheap to read (a stored table)."""
    held = df.select((F.lit(0) if weight is None else F.coalesce(weight, F.lit(0))).cast("long").alias("w")).limit(rows + 1)
    n, total = held.agg(F.count(F.lit(1)), F.coalesce(F.sum("w"), F.lit(0))).first()
    return F.broadcast(df) if n <= rows and total <= size else df


def apart(docs: DataFrame, **columns: Column) -> DataFrame:
    """(own, ...): the rows of ``docs`` as one struct, and columns made of them, which then clash with no name of theirs."""
    return docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("own"), *[c.alias(name) for name, c in columns.items()])


def together(df: DataFrame, like: DataFrame, **changed: Column) -> DataFrame:
    """The columns of ``like`` out of (own, ...), some of them in a changed form."""
    return df.select(*[changed.get(c, F.col("own").getField(c)).alias(c) for c in like.columns])


def spread_join(rows: DataFrame, groups: DataFrame, keys: list[str], by: str, salts: int = 64, share: int = 2000) -> DataFrame:
    """``rows`` joined with ``groups`` (keys, c, ...), a stored frame in which ``c`` is the number of rows of a group. A group that
    holds more than a ``share``-th of all rows is met in ``salts`` tasks; there can be no more than ``share`` of these,
    so that their keys are broadcast whatever the data."""
    total = groups.agg(F.coalesce(F.sum("c"), F.lit(0))).first()[0]
    large = F.col("c") * share > F.lit(total)
    hot = groups.where(large).select(*keys, F.lit(salts).alias("_n"))
    salted = rows.join(F.broadcast(hot), keys, "left").withColumn("_salt", F.pmod(F.xxhash64(by), F.coalesce("_n", F.lit(1))).cast("int")).drop("_n")
    met = groups.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.when(large, salts - 1).otherwise(0))))
    return salted.join(met, [*keys, "_salt"]).drop("_salt", "c")


def texts_of(column: pa.Array) -> pa.Array:
    """Null texts become empty ones."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if pa.types.is_large_string(column.type):
        return pc.fill_null(column, "")
    return pc.fill_null(column.cast(pa.large_string()), "")


def bound_batches(docs: DataFrame, rows: int = 1000) -> DataFrame:
    """``docs``, after the session's Arrow batches are held to ``rows`` rows, as long texts make large batches. The setting is
    read when a plan is run, and so can't be taken back before; it changes no result."""
    conf, key = docs.sparkSession.conf, "spark.sql.execution.arrow.maxRecordsPerBatch"
    now = int(conf.get(key))
    if now <= 0 or now > rows:
        conf.set(key, str(rows))
    return docs


def give_back() -> None:
    """Return freed memory to the system: workers outlive a stage and share an executor's memory with others."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # another C library
        ctypes.CDLL("libc.so.6").malloc_trim(0)


def pieces(batches, max_bytes: int = 4_000_000, text_col: str = "text"):
    """Cut Arrow batches into runs of rows whose texts take about ``max_bytes`` (one row at least)."""
    for batch in batches:
        n = batch.num_rows
        if not n:
            continue
        size = pc.fill_null(pc.binary_length(batch.column(batch.schema.get_field_index(text_col))), 0).to_numpy(zero_copy_only=False)
        acc = np.cumsum(size)
        at = 0
        while at < n:
            base = acc[at - 1] if at else 0
            to = max(at + 1, int(np.searchsorted(acc, base + max_bytes, side="right")))
            yield batch.slice(at, to - at)
            at = to
        give_back()


def ragged_gather(starts: np.ndarray, lengths: np.ndarray, flat: np.ndarray) -> np.ndarray:
    """Concatenate ``flat[starts[i] : starts[i] + lengths[i]]``."""
    total = int(lengths.sum())
    if not total:
        return flat[:0]
    ends = np.cumsum(lengths)
    shift = np.repeat(starts - (ends - lengths), lengths)
    shift += np.arange(total, dtype=shift.dtype)
    return flat[shift]


def row_sums(values: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Sums of ``values`` within the rows that ``offsets`` bound."""
    acc = np.zeros(len(values) + 1, dtype=np.int64)
    np.cumsum(values, out=acc[1:])
    return acc[offsets[1:]] - acc[offsets[:-1]]


def split_units(texts: pa.Array, breaks: tuple[str, ...] = (" ",)) -> tuple[np.ndarray, np.ndarray, pa.Array]:
    """(offsets of rows, code of each unit, distinct units): texts cut at single characters."""
    for extra in breaks[1:]:
        texts = pc.replace_substring(texts, extra, breaks[0])
    cut = pc.split_pattern(texts, breaks[0])
    if isinstance(cut, pa.ChunkedArray):
        cut = cut.combine_chunks()
    offsets = cut.offsets.to_numpy().astype(np.int64)
    coded = cut.values.slice(offsets[0], offsets[-1] - offsets[0]).dictionary_encode() if len(cut) else pa.array([], pa.large_string()).dictionary_encode()
    return offsets - (offsets[0] if len(offsets) else 0), coded.indices.to_numpy().astype(np.int64), coded.dictionary


#: A unit that ends in a plain letter or digit and ASCII punctuation without apostrophes: pre-tokenisers
#: cut between the two, and nothing before the cut depends on what is after it.
STEM = r"^(?P<stem>.*[a-z0-9À-ÖØ-öø-ɏ])(?P<tail>[!-&(-/:-@\[-`{-~]+)$"
SLOT_BITS = 22


class WordTokenizer:
    """Token ids of whole texts by a ``tokenizers`` file whose normaliser lower-cases and whose
    pre-tokeniser never joins text across a space or a newline, nor letters and punctuation. Each
    distinct stem and tail of a space-delimited unit is encoded once and kept in a bounded
    table under its 128-bit hash; a text's ids are the concatenation of its units' ids."""

    def __init__(self, path: str, cache: int = 2_500_000):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer, self.limit = Tokenizer.from_file(path), cache
        self._reset()

    def _reset(self) -> None:
        self.key = np.zeros(1 << SLOT_BITS, dtype=np.uint64)
        self.entry = np.zeros(1 << SLOT_BITS, dtype=np.int32)
        self.check = np.zeros(1 << 16, dtype=np.uint64)
        self.start, self.length = np.zeros(1 << 16, dtype=np.int64), np.zeros(1 << 16, dtype=np.int32)
        self.flat, self.used, self.size = np.zeros(1 << 20, dtype=np.int32), 0, 0

    def _slots(self, keys: np.ndarray) -> np.ndarray:
        """Where each key stands in the open-addressed table, or the free slot for it."""
        mask = (1 << SLOT_BITS) - 1
        at = (keys >> np.uint64(64 - SLOT_BITS)).astype(np.int64)
        seen = self.key[at]
        off = np.flatnonzero((seen != keys) & (seen != 0))
        while len(off):
            at[off] = (at[off] + 1) & mask
            seen = self.key[at[off]]
            off = off[(seen != keys[off]) & (seen != 0)]
        return at

    def _learn(self, units: list[str], keys: np.ndarray, checks: np.ndarray) -> None:
        for at in range(0, len(units), 20_000):
            part = units[at : at + 20_000]
            found = [e.ids for e in self.tokenizer.encode_batch_fast(part, add_special_tokens=False)]
            lengths = np.fromiter(map(len, found), dtype=np.int64, count=len(found))
            total, k, n = int(lengths.sum()), self.size, len(part)
            while self.used + total > len(self.flat):
                self.flat = np.concatenate([self.flat, np.zeros_like(self.flat)])
            while k + n > len(self.start):
                self.start, self.length, self.check = (np.concatenate([x, np.zeros_like(x)]) for x in (self.start, self.length, self.check))
            self.flat[self.used : self.used + total] = np.fromiter(itertools.chain.from_iterable(found), dtype=np.int32, count=total)
            self.length[k : k + n], self.start[k : k + n] = lengths, self.used + np.cumsum(lengths) - lengths
            self.check[k : k + n] = checks[at : at + n]
            self.used, self.size = self.used + total, k + n
            todo = np.arange(n)
            mine = keys[at : at + n]
            while len(todo):  # of several keys on one free slot the last stays, the others look on
                slot = self._slots(mine[todo])
                self.key[slot] = mine[todo]
                self.entry[slot] = k + todo
                todo = todo[self.entry[slot] != k + todo]

    def _entries(self, distinct: pa.Array) -> np.ndarray:
        """The entry of each distinct string; makes missing ones."""
        words = distinct.to_pylist()
        raw = np.frombuffer(b"".join(map(xxhash.xxh3_128_digest, words)), dtype="<u8").reshape(-1, 2)
        keys, checks = np.maximum(raw[:, 0], 1), raw[:, 1]
        slot = self._slots(keys)
        new = np.flatnonzero(self.key[slot] == 0)
        if len(new):
            if self.size + len(new) > self.limit and self.size:
                self._reset()
                new = np.arange(len(words))
            if self.size + len(new) > 3 << (SLOT_BITS - 2):
                raise ValueError("a batch has too many distinct words for the table")
            self._learn([words[i] for i in new], keys[new], checks[new])
            slot = self._slots(keys)
        entry = self.entry[slot]
        if not (self.check[entry] == checks).all():
            raise ValueError("two words share half of their hashes")
        return entry

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all rows one after another, offsets of rows)."""
        offsets, codes, distinct = split_units(texts, (" ", "\n"))
        if not len(distinct):
            return np.zeros(0, np.int32), offsets
        # Special tokens are met as they are written, so a unit that may hold one stays as it is.
        special = pc.match_substring(distinct, "<|")
        plain = pc.if_else(special, distinct, pc.ascii_lower(distinct))
        parts = pc.extract_regex(pc.if_else(special, pa.scalar("", pa.large_string()), plain), STEM)
        halves = []
        for name, other in (("stem", plain), ("tail", pa.scalar("", pa.large_string()))):
            half = pc.coalesce(pc.struct_field(parts, name), other).dictionary_encode()
            halves.append((half.indices.to_numpy(), half.dictionary))
        stems = len(halves[0][1])
        both = pa.concat_arrays([halves[0][1], halves[1][1]])
        entry = self._entries(both)
        pair = np.empty(2 * len(distinct), dtype=np.int32)
        pair[0::2], pair[1::2] = entry[halves[0][0]], entry[stems + halves[1][0]]
        lengths = self.length[pair].astype(np.int64)
        flat = ragged_gather(self.start[pair], lengths, self.flat)
        unit = lengths[0::2] + lengths[1::2]
        start = np.cumsum(unit) - unit
        lengths = unit[codes]
        ids = ragged_gather(start[codes], lengths, flat)
        acc = np.zeros(len(lengths) + 1, dtype=np.int64)
        np.cumsum(lengths, out=acc[1:])
        return ids, acc[offsets]


_tokenizers: dict[str, WordTokenizer] = {}


def word_tokenizer(path: str) -> WordTokenizer:
    """One a worker process."""
    if path not in _tokenizers:
        _tokenizers[path] = WordTokenizer(path)
    return _tokenizers[path]


def vocabulary_path(name: str) -> str:
    """Where a public vocabulary file lies on this machine."""
    from kshell import _tokenizer_assets

    return _tokenizer_assets.path(name)


def crc_of_ids(ids: np.ndarray) -> int:
    return zlib.crc32(np.ascontiguousarray(ids, dtype="<u4").view(np.uint8))
