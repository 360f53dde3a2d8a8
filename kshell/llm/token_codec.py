"""Token files by static asymmetric numeral systems.

One frequency table, counted over all tokens, is shared by every block. A block holds the
ids of consecutive documents; its tokens are dealt to interleaved lanes, each a 64-bit coder
state that gives off 32-bit words. Every ``stride`` steps a checkpoint keeps the lane states
and the place in the word stream, so that a reader can start there; a CRC-32 covers the
payload and another one the decoded ids. Blocks are rows of Parquet files: file ``n`` holds
range ``n`` of doc_id, rows are in ascending order, and Spark's commit protocol makes the
write survive lost executors.

Cases: a null text is an empty one (only the end id is written); documents of any length are
cut over blocks; repeated rows are kept, rows of one doc_id next to each other ordered by
their ids' bytes; an empty table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from kshell.llm import common

SCALE_BITS = 20  # frequencies sum to 2**20
LANES = 1024
STRIDE = 256
BLOCK_TOKENS = 1 << 20
END_ID = 2
LOW = np.uint64(1 << 31)
WORD = np.uint64(32)
TOKENS = "doc_id bigint, n_tokens bigint, ids binary"
BLOCKS = (
    "part int, block int, first_token bigint, n_tokens bigint, doc_ids binary, doc_parts binary, "
    "lanes int, stride int, payload binary, states binary, checkpoints binary, payload_crc32 bigint, ids_crc32 bigint"
)


def scaled_frequencies(counts: np.ndarray, bits: int = SCALE_BITS) -> np.ndarray:
    """Integer frequencies of at least 1 for every id, summing to ``2**bits``."""
    total, room = int(counts.sum()), (1 << bits) - len(counts)
    if room < 0:
        raise ValueError("the scale is too small for the vocabulary")
    freq = 1 + (counts.astype(np.float64) / max(total, 1) * room).astype(np.int64)
    freq[int(np.argmax(freq))] += (1 << bits) - int(freq.sum())
    return freq


class Codec:
    """Encoder and decoder of blocks under one frequency table."""

    def __init__(self, freq: np.ndarray, bits: int = SCALE_BITS):
        self.bits, self.freq = np.uint64(bits), freq.astype(np.uint64)
        self.base = (np.cumsum(freq) - freq).astype(np.uint64)
        self.limit = self.freq << np.uint64(63 - bits)
        self.symbol = np.repeat(np.arange(len(freq), dtype=np.int32), freq)

    def encode(self, ids: np.ndarray, lanes: int = LANES, stride: int = STRIDE) -> dict:
        steps = -(-len(ids) // lanes)
        state = np.full(lanes, LOW, dtype=np.uint64)
        words: list[np.ndarray] = []
        saved: list[tuple[int, np.ndarray]] = []
        given = 0
        for step in range(steps - 1, -1, -1):
            s = ids[step * lanes : (step + 1) * lanes]
            x, f = state[: len(s)], self.freq[s]
            full = x >= self.limit[s]
            if full.any():
                words.append((x[full] & np.uint64(0xFFFFFFFF)).astype(np.uint32))
                given += len(words[-1])
                x[full] >>= WORD
            q = x // f
            state[: len(s)] = (q << self.bits) + (x - q * f) + self.base[s]
            if step % stride == 0 and step:
                saved.append((given, state.copy()))
        saved.reverse()
        stream = np.concatenate(words[::-1]) if words else np.zeros(0, np.uint32)
        payload = stream.astype("<u4").tobytes()
        return {
            "payload": payload,
            "states": state.astype("<u8").tobytes(),
            "checkpoints": b"".join(np.uint64(given - g).astype("<u8").tobytes() + s.astype("<u8").tobytes() for g, s in saved),
            "payload_crc32": zlib.crc32(payload),
            "ids_crc32": common.crc_of_ids(ids),
        }

    def decode(self, n: int, payload: bytes, states: bytes, lanes: int, first_step: int = 0, last_step: int | None = None, at: int = 0) -> np.ndarray:
        """Tokens of the steps from ``first_step`` on, given the lane states and stream place there."""
        steps = -(-n // lanes)
        last_step = steps if last_step is None else min(last_step, steps)
        stream = np.frombuffer(payload, dtype="<u4")
        state = np.frombuffer(states, dtype="<u8").astype(np.uint64)
        out = np.empty(max(0, min(n, last_step * lanes) - first_step * lanes), dtype=np.int32)
        mask = np.uint64((1 << int(self.bits)) - 1)
        done = 0
        for step in range(first_step, last_step):
            m = min(lanes, n - step * lanes)
            x = state[:m]
            slot = x & mask
            s = self.symbol[slot]
            out[done : done + m] = s
            done += m
            x = self.freq[s] * (x >> self.bits) + slot - self.base[s]
            need = x < LOW
            k = int(np.count_nonzero(need))
            if k:
                x[need] = (x[need] << WORD) | stream[at : at + k]
                at += k
            state[:m] = x
        return out

    def decode_from(self, block: dict, checkpoint: int) -> np.ndarray:
        """The tokens from checkpoint ``checkpoint`` (1 is the first) to the end of the block."""
        size = 8 * (1 + block["lanes"])
        raw = block["checkpoints"][(checkpoint - 1) * size : checkpoint * size]
        at = int(np.frombuffer(raw[:8], dtype="<u8")[0])
        total = len(block["payload"]) // 4
        # the stored place counts words from the end of encoding, hence words already read
        return self.decode(block["n_tokens"], block["payload"], raw[8:], block["lanes"], checkpoint * block["stride"], None, at) if at <= total else np.zeros(0, np.int32)


def token_rows(docs: DataFrame, vocabulary: str, end_id: int | None = END_ID) -> DataFrame:
    """(doc_id, n_tokens, ids as little-endian 16-bit integers) of every whole text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tok = common.word_tokenizer(common.vocabulary_path(vocabulary))
        if tok.tokenizer.get_vocab_size() > 1 << 16:
            raise ValueError("ids must fit 16 bits")
        for part in common.pieces(batches):
            ids, offsets = tok.encode(common.texts_of(part.column("text")))
            ids = ids.astype("<u2")
            tail = b"" if end_id is None else np.uint16(end_id).astype("<u2").tobytes()
            n = np.diff(offsets) + (end_id is not None)
            blobs = [ids[a:b].tobytes() + tail for a, b in zip(offsets[:-1], offsets[1:], strict=True)]
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(n), pa.array(blobs, pa.binary())], ["doc_id", "n_tokens", "ids"])

    docs = common.bound_batches(docs)
    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, TOKENS)


def token_counts(tokens: DataFrame, size: int) -> np.ndarray:
    """How often each id occurs in all rows; the driver gets one row an id of the vocabulary."""

    def run(batches):
        acc = np.zeros(size, dtype=np.int64)
        for batch in batches:
            for blob in batch.column("ids"):
                acc += np.bincount(np.frombuffer(blob.as_buffer(), dtype="<u2"), minlength=size)
        seen = np.flatnonzero(acc)
        yield pa.RecordBatch.from_arrays([pa.array(seen), pa.array(acc[seen])], ["id", "n"])

    rows = tokens.select("ids").mapInArrow(run, "id bigint, n bigint").groupBy("id").agg(F.sum("n").alias("n")).toArrow()
    out = np.zeros(size, dtype=np.int64)
    out[rows.column("id").to_numpy()] = rows.column("n").to_numpy()
    return out


def write_token_files(tokens: DataFrame, path: str, counts: np.ndarray, partitions: int, block_tokens: int = BLOCK_TOKENS) -> None:
    """Encode rows of ``token_rows`` in ascending doc_id order into files under ``path``."""
    spark = tokens.sparkSession
    freq = spark.sparkContext.broadcast(scaled_frequencies(counts))

    def run(batches):
        from pyspark import TaskContext

        codec, part, number, first = Codec(freq.value), TaskContext.get().partitionId(), 0, 0
        held: list[np.ndarray] = []
        docs: list[int] = []
        sizes: list[int] = []
        n = 0

        def block():
            nonlocal held, docs, sizes, n, number, first
            made = codec.encode(np.concatenate(held))
            row = {"part": part, "block": number, "first_token": first, "n_tokens": n, "doc_ids": np.array(docs, "<i8").tobytes(), "doc_parts": np.array(sizes, "<i8").tobytes(), "lanes": LANES, "stride": STRIDE} | made
            first, number, n, held, docs, sizes = first + n, number + 1, 0, [], [], []
            return pa.RecordBatch.from_pylist([row], schema)

        schema = pa.schema([("part", pa.int32()), ("block", pa.int32()), ("first_token", pa.int64()), ("n_tokens", pa.int64()), ("doc_ids", pa.binary()), ("doc_parts", pa.binary()), ("lanes", pa.int32()), ("stride", pa.int32()), ("payload", pa.binary()), ("states", pa.binary()), ("checkpoints", pa.binary()), ("payload_crc32", pa.int64()), ("ids_crc32", pa.int64())])
        for batch in batches:
            for doc, blob in zip(batch.column("doc_id").to_pylist(), batch.column("ids"), strict=True):
                ids = np.frombuffer(blob.as_buffer(), dtype="<u2").astype(np.int64)
                at = 0
                while at < len(ids):
                    take = min(len(ids) - at, block_tokens - n)
                    held.append(ids[at : at + take])
                    docs.append(doc)
                    sizes.append(take if at + take == len(ids) else -take)  # negative: the document goes on
                    n, at = n + take, at + take
                    if n == block_tokens:
                        yield block()
        if n:
            yield block()

    ordered = tokens.select("doc_id", "ids").repartitionByRange(partitions, "doc_id").sortWithinPartitions("doc_id", "ids")
    ordered.mapInArrow(run, BLOCKS).write.option("compression", "none").parquet(f"{path}/blocks")
    table = spark.createDataFrame([(int(SCALE_BITS), scaled_frequencies(counts).astype("<i4").tobytes())], "scale_bits int, frequencies binary")
    table.coalesce(1).write.parquet(f"{path}/table")


def read_token_files(spark: SparkSession, path: str) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32) of each document, decoded from the files with both checksums held."""
    freq = spark.sparkContext.broadcast(np.frombuffer(spark.read.parquet(f"{path}/table").first()["frequencies"], dtype="<i4").astype(np.int64))
    blocks = spark.read.schema(BLOCKS).parquet(f"{path}/blocks")

    def run(batches):
        codec = Codec(freq.value)
        for batch in batches:
            for row in batch.to_pylist():
                if zlib.crc32(row["payload"]) != row["payload_crc32"]:
                    raise OSError("a block's payload doesn't match its checksum")
                ids = codec.decode(row["n_tokens"], row["payload"], row["states"], row["lanes"])
                if common.crc_of_ids(ids) != row["ids_crc32"]:
                    raise OSError("a block's ids don't match their checksum")
                docs, sizes = np.frombuffer(row["doc_ids"], "<i8"), np.frombuffer(row["doc_parts"], "<i8")
                ends = np.cumsum(np.abs(sizes))
                raw = ids.astype("<u4")
                cut = (sizes < 0) | (np.arange(len(sizes)) == 0)  # parts that may meet parts of other blocks
                crc = np.array([zlib.crc32(raw[e - abs(k) : e].view(np.uint8)) for e, k in zip(ends, sizes, strict=True)], dtype=np.int64)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(docs), pa.array(np.full(len(docs), row["part"], np.int32)), pa.array(row["first_token"] + ends - np.abs(sizes)), pa.array(np.abs(sizes)), pa.array(crc), pa.array(sizes < 0), pa.array([raw[e - abs(k) : e].tobytes() if c else None for e, k, c in zip(ends, sizes, cut, strict=True)], pa.binary())],
                    ["doc_id", "part", "first", "n", "crc", "open", "raw"],
                )

    # Totals of the files: one row a file. Their running sum is the start of each file.
    totals = blocks.groupBy("part").agg(F.sum("n_tokens").alias("n")).toArrow()
    part, n = totals.column("part").to_numpy(), totals.column("n").to_numpy()
    order = np.argsort(part)
    begin = dict(zip(part[order].tolist(), (np.cumsum(n[order]) - n[order]).tolist(), strict=True))
    starts = spark.createDataFrame(list(begin.items()) or [(-1, 0)], "part int, begin bigint")
    pieces = blocks.mapInArrow(run, "doc_id bigint, part int, first bigint, n bigint, crc bigint, open boolean, raw binary")
    pieces = pieces.join(F.broadcast(starts), "part").withColumn("first", F.col("first") + F.col("begin"))

    def joined(batches):
        """Parts of documents that were cut over blocks come together here, sorted by place."""
        held = None
        for batch in batches:
            out = []
            for doc, first, size, crc, goes_on, raw in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "first", "n", "crc", "open", "raw")), strict=True):
                if held is not None:
                    held = (held[0], held[1], held[2] + size, zlib.crc32(raw, held[3]))
                else:
                    held = (doc, first, size, crc)
                if not goes_on:
                    out.append(held)
                    held = None
            yield pa.RecordBatch.from_arrays([pa.array([x[i] for x in out], pa.int64()) for i in range(4)], ["doc_id", "start", "n_tokens", "ids_crc32"])

    return pieces.repartition(F.col("doc_id")).sortWithinPartitions("doc_id", "first").mapInArrow(joined, "doc_id bigint, start bigint, n_tokens bigint, ids_crc32 bigint")


def encode_documents(docs: DataFrame, vocabulary: str = "word_bpe_49k.json", end_id: int = END_ID, path: str | None = None) -> str:
    """Tokenise every document and write the token files; returns their path."""
    spark = docs.sparkSession
    path = path or common.scratch(spark, "token-files")
    held = common.scratch(spark, "token-rows")
    token_rows(docs, vocabulary, end_id).write.option("compression", "zstd").parquet(held)
    tokens = spark.read.schema(TOKENS).parquet(held)
    from tokenizers import Tokenizer

    size = Tokenizer.from_file(common.vocabulary_path(vocabulary)).get_vocab_size()
    partitions = max(int(spark.conf.get("spark.sql.shuffle.partitions")), tokens.rdd.getNumPartitions())
    write_token_files(tokens, path, token_counts(tokens, size), partitions)
    common.delete_path(spark, held)
    return path
