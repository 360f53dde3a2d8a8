"""Sum-of-squares online packing.

Each scan partition packs its own documents in arrival order. A document's whole windows of
``window`` tokens become sequences at once; its rest goes to the fill level that makes the sum
of squared counts of partially filled windows smallest, the counts being kept in one array
over levels. A window that reaches ``window`` is closed. When more than ``OPEN`` windows are open, the
fullest one is topped up with the end of the emptiest one, a document being cut there.
The windows that are open at the end of a partition go to a second round of the same
packing, in which a task takes those of ``GROUP`` partitions and each is an item of its own size. At its
end the fullest windows are topped up from the emptiest ones until one is left, which is cut into
lengths that are powers of two (these need no padding). Memory is the array, the pieces of open windows and one
batch of rows.

Cases: null and empty texts give one piece of the end id; documents longer than a window are
cut; repeated rows are packed each; an empty table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kshell.llm import common

WINDOW = 4096
END_ID = 2
#: Open windows of a task, and partitions whose open windows meet in one task of the second round.
OPEN, GROUP = 256, 4
PIECES = "doc_id bigint, start bigint, length bigint, ids_crc32 bigint, doc_tokens bigint, sequence_id bigint, offset bigint"
COLUMNS = [x.split()[0] for x in PIECES.split(", ")]


class SumOfSquares:
    """The level array and the windows that stand at each level."""

    def __init__(self, window: int):
        self.window, self.count = window, np.zeros(window + 1, dtype=np.int64)
        self.at: list[list[int]] = [[] for _ in range(window + 1)]

    def place(self, size: int) -> tuple[int, int]:
        """(level to put an item of ``size`` on, the level's newest window or -1 for a new one)."""
        n, c = self.count, self.window
        # growth of the sum of squares: level h loses a window (if h > 0), level h + size gains one (if below c)
        gain = 2 * n[size : c + 1] + 1
        gain[-1] = 0
        gain[1:] -= 2 * n[1 : c + 1 - size] - 1
        gain[1:][n[1 : c + 1 - size] == 0] = np.iinfo(np.int64).max
        h = len(gain) - 1 - int(np.argmin(gain[::-1]))  # the fullest of equal levels
        bin_id = -1
        if h:
            n[h] -= 1
            bin_id = self.at[h].pop()
        return h, bin_id

    def put(self, bin_id: int, level: int) -> None:
        if level < self.window:
            self.count[level] += 1
            self.at[level].append(bin_id)

    def take(self, level: int) -> int:
        self.count[level] -= 1
        return self.at[level].pop()

    def ends(self) -> tuple[int, int]:
        """The lowest and the highest level that a window stands at."""
        used = np.flatnonzero(self.count)
        return int(used[0]), int(used[-1])


#: (doc_id, start, ids as bytes, tokens of the document)
Piece = tuple[int, int, bytes, int]


class Packer:
    """Packs pieces one window's rest after another; ``rows`` holds the finished ones."""

    def __init__(self, base: int, window: int = WINDOW, most: int = OPEN):
        self.sos, self.window, self.next, self.most = SumOfSquares(window), window, base, most
        self.open: dict[int, list[Piece]] = {}
        self.rows: list[tuple] = []
        self.ruled = self.cut = 0  # tokens that the rule has placed, and those that were moved to top a window up

    def _new(self) -> int:
        self.next += 1
        return self.next - 1

    def _close(self, seq: int, parts: list[Piece]) -> None:
        offset = 0
        for doc, start, raw, total in parts:
            n = len(raw) // 4
            self.rows.append((doc, start, n, zlib.crc32(raw), total, seq, offset))
            offset += n

    def add(self, doc: int, ids: np.ndarray) -> None:
        """A document: its whole windows, then its rest."""
        total, w = len(ids), self.window
        raw = ids.astype("<u4").tobytes()
        whole = total - total % w
        for start in range(0, whole, w):
            self._close(self._new(), [(doc, start, raw[4 * start : 4 * (start + w)], total)])
        if total > whole:
            self.place([(doc, whole, raw[4 * whole :], total)], total - whole)

    def place(self, parts: list[Piece], size: int) -> None:
        """Put pieces of ``size`` tokens together where the rule says."""
        level, bin_id = self.sos.place(size)
        held = self.open.pop(bin_id) if level else []
        self.ruled += size
        if level + size == self.window:
            self._close(self._new(), held + parts)
            return
        bin_id = bin_id if level else self._new()
        self.open[bin_id] = held + parts
        self.sos.put(bin_id, level + size)
        while len(self.open) > self.most:
            self.top_up()

    def top_up(self) -> None:
        """Close the fullest window with the end of the emptiest one, or with all of it and go on."""
        low, high = self.sos.ends()
        seq = self.sos.take(high)
        full, gap = self.open.pop(seq), self.window - high
        while gap and self.open:
            low, _ = self.sos.ends()
            giver = self.sos.take(low)
            parts = self.open[giver]
            while gap and parts:
                doc, start, raw, total = parts.pop()
                keep = max(0, len(raw) // 4 - gap)
                full.append((doc, start + keep, raw[4 * keep :], total))
                gap, low, self.cut = gap - (len(raw) // 4 - keep), low - (len(raw) // 4 - keep), self.cut + len(raw) // 4 - keep
                if keep:
                    parts.append((doc, start, raw[: 4 * keep], total))
            if parts:
                self.sos.put(giver, low)
            else:
                del self.open[giver]
        if gap:  # all that was open
            self.open[seq] = full
            self.sos.put(seq, self.window - gap)
        else:
            self._close(seq, full)

    def finish(self) -> None:
        """Top windows up until one is left, and cut that one into powers of two."""
        while len(self.open) > 1:
            self.top_up()
        for parts in self.open.values():
            left = sum(len(p[2]) // 4 for p in parts)
            room, held = 0, []
            for doc, start, raw, total in parts:
                while raw:
                    if not room:
                        room = 1 << (left.bit_length() - 1)
                        left -= room
                    n = min(room, len(raw) // 4)
                    held.append((doc, start, raw[: 4 * n], total))
                    raw, start, room = raw[4 * n :], start + n, room - n
                    if not room:
                        self._close(self._new(), held)
                        held = []
        self.open, self.sos = {}, SumOfSquares(self.window)

    def done(self) -> list[pa.Array]:
        """The finished pieces, taken away."""
        rows, self.rows = self.rows, []
        return [pa.array(x, pa.int64()) for x in (zip(*rows, strict=True) if rows else [[]] * len(COLUMNS))]


def first_round(docs: DataFrame, vocabulary: str, end_id: int, window: int, most: int) -> DataFrame:
    """Finished pieces, and with ``ids`` the pieces of the windows still open: their sequence_id is the window's number in
    its partition ``part``, their offset the place there."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        tok = common.word_tokenizer(common.vocabulary_path(vocabulary))
        part_id = TaskContext.get().partitionId()
        packer = Packer(part_id << 36, window, most)
        for part in common.pieces(batches):
            ids, offsets = tok.encode(common.texts_of(part.column("text")))
            for doc, a, b in zip(part.column("doc_id").to_pylist(), offsets[:-1].tolist(), offsets[1:].tolist(), strict=True):
                packer.add(doc, np.append(ids[a:b], end_id))
            done = packer.done()
            if len(done[0]):
                yield pa.RecordBatch.from_arrays([*done, pa.nulls(len(done[0]), pa.int64()), pa.nulls(len(done[0]), pa.binary())], [*COLUMNS, "part", "ids"])
        if packer.open:
            # the fullest first, so that the next round fills them up
            rest = sorted(packer.open.values(), key=lambda parts: -sum(len(p[2]) for p in parts))
            rows = [(doc, start, len(raw) // 4, 0, total, i, j, part_id, raw) for i, parts in enumerate(rest) for j, (doc, start, raw, total) in enumerate(parts)]
            types = [pa.int64()] * (len(COLUMNS) + 1) + [pa.binary()]
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows, strict=True), types, strict=True)], [*COLUMNS, "part", "ids"])

    docs = common.bound_batches(docs)
    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, f"{PIECES}, part bigint, ids binary")


def second_round(open_: DataFrame, window: int, most: int, group: int) -> DataFrame:
    """Pieces of the windows that the first round left open, those of ``group`` partitions packed together."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        packer, parts, at = None, [], (None, None, None)

        def put() -> None:
            if parts:
                packer.place(list(parts), sum(len(p[2]) // 4 for p in parts))
                parts.clear()

        for batch in batches:
            for g, part, seq, doc, start, total, raw in zip(*(batch.column(c).to_pylist() for c in ("group", "part", "sequence_id", "doc_id", "start", "doc_tokens", "ids")), strict=True):
                if (g, part, seq) != at and packer:
                    put()
                if g != at[0]:
                    if packer:
                        packer.finish()
                        yield pa.RecordBatch.from_arrays(packer.done(), COLUMNS)
                    packer = Packer((1 << 62) + (g << 36), window, most)
                at = (g, part, seq)
                parts.append((doc, start, raw, total))
        if packer:
            put()
            packer.finish()
            yield pa.RecordBatch.from_arrays(packer.done(), COLUMNS)

    rows = open_.withColumn("group", F.floor(F.col("part") / group).cast("long"))
    rows = rows.repartition("group").sortWithinPartitions("group", "part", "sequence_id", "offset")
    return rows.select("group", "part", "sequence_id", "doc_id", "start", "doc_tokens", "ids").mapInArrow(run, PIECES)


def pack_documents(docs: DataFrame, vocabulary: str = "word_bpe_49k.json", end_id: int = END_ID, window: int = WINDOW, most: int = OPEN, group: int = GROUP) -> DataFrame:
    """One row a piece of a document: its sequence, its place there and the CRC-32 of its ids."""
    first = common.stored(first_round(docs, vocabulary, end_id, window, most), "packed")
    return first.where("ids is null").select(*COLUMNS).unionByName(second_round(first.where("ids is not null"), window, most, group))
