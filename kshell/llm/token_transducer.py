"""Token counts by a compiled finite-state transducer.

A byte-fallback BPE model is compiled, as its transitions are first met, into a deterministic
transducer. After a prefix of the text the BPE tokens of that prefix are known; what may
still change is only which token ends where a later token could begin. So a state holds the open
suffix (the longest suffix that begins some token) and, for each of its lengths that begins a
token, the last BPE token before that suffix and how many tokens fewer it stands for. A
transition reads one character and is annotated with the change of the token count. Two
neighbouring tokens belong to the BPE of a text if and only if BPE leaves the two of them alone
apart, which decides between the tokens that may end at a character.

No token holds a space after another character, so a space that follows one takes the transducer back
to where it was at the text's begin. A chunk of a text is a map from states to (state, count): up to its
first such space it depends on the state that it is entered with, and from there on it doesn't.
Maps compose associatively, and a pairwise scan over the chunks of a text gives its count. The
chunks of a batch are compiled together: their distinct (number of spaces, unit) pairs run through the
transition table side by side in NumPy. Runs of spaces of any length are stepped through once, until
their states repeat.

Cases: null and empty texts have 0 tokens; runs of spaces and texts without spaces may be of any length, their time
is linear; repeated rows are counted each; empty tables give no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kshell.llm import common

MARK = "▁"
CHUNK = 1 << 16
SLOT_BITS = 21


class Transducer:
    """Lazily determinised transducer of one sentencepiece BPE model."""

    def __init__(self, path: str):
        import sentencepiece

        sp = self.sp = sentencepiece.SentencePieceProcessor(model_file=path)
        self.score: dict[str, float] = {}
        for i in range(sp.get_piece_size()):
            if not (sp.is_control(i) or sp.is_unknown(i) or sp.is_byte(i) or sp.is_unused(i)):
                self.score[sp.id_to_piece(i)] = sp.get_score(i)
        self.chars = {p for p in self.score if len(p) == 1}
        self.longest = max(map(len, self.score))
        # Only pieces that BPE itself leaves whole can end up in a result.
        self.whole: dict[str, bool] = {}
        self.begins: set[str] = {p[:k] for p in self.score for k in range(1, len(p))}
        self.pair: dict[tuple[str, str], bool] = {}
        if any(MARK in p.lstrip(MARK) for p in self.score):
            raise ValueError("a piece holds a space after another character")
        self._forget()

    def _forget(self) -> None:
        """Start the compiled table anew; done when it is full, as its parts are made again on demand."""
        self.state: dict[tuple, int] = {}
        self.what: list[tuple] = []
        self.shared: dict[tuple, tuple] = {}
        self.key = np.full(1 << SLOT_BITS, -1, dtype=np.int64)
        self.to = np.zeros(1 << SLOT_BITS, dtype=np.int32)
        self.gain = np.zeros(1 << SLOT_BITS, dtype=np.int16)
        self.filled = 0
        self.start = self._id(((0, "", 0),), "")
        self.runs: list[tuple[int, int]] = [(self.start, 0)]  # (state, tokens) after so many spaces
        self.loop: tuple[int, int] | None = None  # from which of them on the states repeat, and its tokens a turn

    def bpe(self, text: str) -> list[str]:
        """Plain BPE: join the best-scored neighbouring pair, the leftmost of equals."""
        parts = list(text)
        while len(parts) > 1:
            best, at = None, -1
            for i in range(len(parts) - 1):
                s = self.score.get(parts[i] + parts[i + 1])
                if s is not None and (best is None or s > best):
                    best, at = s, i
            if best is None:
                break
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
        return parts

    def is_whole(self, piece: str) -> bool:
        if piece not in self.whole:
            self.whole[piece] = piece in self.score and self.bpe(piece) == [piece]
        return self.whole[piece]

    def apart(self, left: str, right: str) -> bool:
        """Whether BPE keeps the border between two neighbouring tokens."""
        if not left:
            return True
        key = (left, right)
        if key not in self.pair:
            if len(self.pair) > 2_000_000:
                self.pair.clear()
            self.pair[key] = self.bpe(left + right) == [left, right]
        return self.pair[key]

    def _id(self, held: tuple, suffix: str) -> int:
        held = tuple(self.shared.setdefault(x, x) for x in held)
        n = self.state.setdefault((held, suffix), len(self.what))
        if n == len(self.what):
            self.what.append((held, suffix))
        return n

    def step(self, state: int, char: str) -> tuple[int, int]:
        """(next state, change of the count) on one character; makes the transition."""
        held, suffix = self.what[state]
        if char == MARK and held[-1][1] and not held[-1][1].endswith(MARK):
            return self.step(self.start, char)
        if char not in self.chars:
            return self.start, len(char.encode("utf-8", "surrogatepass"))
        grown = suffix + char
        for k, last, count in held:  # longest first
            piece = grown[len(grown) - k - 1 :]
            if self.is_whole(piece) and self.apart(last, piece):
                token, change = piece, count + 1
                break
        else:
            raise AssertionError(f"no token ends at {grown!r}")
        kept = [(k + 1, last, count - change) for k, last, count in held if grown[len(grown) - k - 1 :] in self.begins]
        open_length = kept[0][0] if kept else 0
        return self._id((*kept, (0, token, 0)), grown[len(grown) - open_length :] if open_length else ""), change

    def slots(self, keys: np.ndarray) -> np.ndarray:
        """Where each (state, character) key stands in the open-addressed table, or the free slot for it."""
        at = ((keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - SLOT_BITS)).astype(np.int64)
        seen = self.key[at]
        off = np.flatnonzero((seen != keys) & (seen >= 0))
        while len(off):
            at[off] = (at[off] + 1) & ((1 << SLOT_BITS) - 1)
            seen = self.key[at[off]]
            off = off[(seen != keys[off]) & (seen >= 0)]
        return at

    def moves(self, state: np.ndarray, points: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Next states and count changes of many (state, character) pairs; makes missing transitions."""
        keys = (state.astype(np.int64) << 21) | points
        at = self.slots(keys)
        absent = self.key[at] < 0
        if absent.any():
            for k in np.unique(keys[absent]).tolist():
                to, change = self.step(k >> 21, chr(k & ((1 << 21) - 1)))
                i = int(self.slots(np.array([k]))[0])
                self.key[i], self.to[i], self.gain[i] = k, to, change
                self.filled += 1
                if self.filled * 10 > 7 << SLOT_BITS:
                    raise OverflowError
            at = self.slots(keys)
        return self.to[at], self.gain[at]

    def run(self, text: str, state: int | None = None) -> tuple[int, int]:
        """(state, tokens) after reading ``text``, one character at a time."""
        state, total = self.start if state is None else state, 0
        for char in text:
            state, change = self.step(state, char)
            total += change
        return state, total

    def spaces(self, n: int) -> tuple[int, int]:
        """(state, tokens) after ``n`` spaces from the begin."""
        while self.loop is None and len(self.runs) <= n:
            state, total = self.runs[-1]
            state, change = self.step(state, MARK)
            seen = [i for i, (s, _) in enumerate(self.runs) if s == state]
            self.runs.append((state, total + change))
            if seen:
                self.loop = seen[0], total + change - self.runs[seen[0]][1]
        if n < len(self.runs):
            return self.runs[n]
        first, turn = self.loop
        period = len(self.runs) - 1 - first
        state, total = self.runs[first + (n - first) % period]
        return state, total + (n - first) // period * turn

    def count_units(self, units: pa.Array, marks: np.ndarray) -> np.ndarray:
        """Tokens of each unit after so many spaces, all units side by side."""
        if self.filled * 2 > 1 << SLOT_BITS:
            self._forget()
        try:
            return self._count_units(units, marks)
        except OverflowError:  # more transitions than slots in one batch
            self._forget()
            if len(units) < 1000:
                each = [(self.spaces(m), u) for m, u in zip(marks.tolist(), units.to_pylist(), strict=True)]
                return np.array([n + self.run(u, s)[1] for (s, n), u in each], dtype=np.int64)
            half = len(units) // 2
            return np.concatenate([self.count_units(units.slice(0, half), marks[:half]), self.count_units(units.slice(half), marks[half:])])

    def _count_units(self, units: pa.Array, marks: np.ndarray) -> np.ndarray:
        kinds, kind = np.unique(marks, return_inverse=True)
        entered = np.array([self.spaces(m) for m in kinds.tolist()], dtype=np.int64).reshape(-1, 2)[kind]
        begin, total = entered[:, 0], entered[:, 1].copy()
        sizes = pc.binary_length(units).to_numpy(zero_copy_only=False)
        short = np.flatnonzero((sizes <= 64) & (sizes > 0))
        for i in np.flatnonzero(sizes > 64):
            total[i] += self.run(units[int(i)].as_py(), int(begin[i]))[1]
        if not len(short):
            return total
        raw = "".join(units.take(pa.array(short)).to_pylist()).encode("utf-32-le", "surrogatepass")
        points = np.frombuffer(raw, dtype="<u4")
        lengths = pc.utf8_length(units).to_numpy(zero_copy_only=False)[short]
        first = np.cumsum(lengths) - lengths
        order = np.argsort(-lengths, kind="stable")
        at, left = first[order], lengths[order]
        state, acc = begin[short][order], np.zeros(len(short), dtype=np.int64)
        for step in range(int(left[0])):
            m = int(np.searchsorted(-left, -step, side="left"))  # those longer than step
            to, gain = self.moves(state[:m], points[at[:m] + step])
            state[:m] = to
            acc[:m] += gain
        total[short[order]] += acc
        return total


@dataclass(frozen=True)
class StateMap:
    """What a chunk does to the state that it is entered with: ``head`` is what it reads before its first space after another
    character; from there on it gives ``gain`` tokens and leaves in state ``to``, whatever the entry. Without such a
    space (``to`` is None), all of it is head."""

    head: tuple[str, ...]
    to: int | None
    gain: int

    def __call__(self, t: Transducer, state: int) -> tuple[int, int]:
        total = 0
        for piece in self.head:
            state, n = t.run(piece.replace(" ", MARK), state)
            total += n
        return (state, total) if self.to is None else (self.to, total + self.gain)

    def then(self, t: Transducer, other: StateMap) -> StateMap:
        """First this, then ``other``; associative."""
        if self.to is None:
            return StateMap(self.head + other.head, other.to, other.gain)
        to, gain = other(t, self.to)
        return StateMap(self.head, to, self.gain + gain)


def scan(t: Transducer, maps: list[StateMap]) -> StateMap:
    """Composition of all maps, pairwise as a parallel scan would."""
    while len(maps) > 1:
        maps = [maps[i].then(t, maps[i + 1]) if i + 1 < len(maps) else maps[i] for i in range(0, len(maps), 2)]
    return maps[0]


_compiled: dict[str, Transducer] = {}


def transducer(path: str) -> Transducer:
    if path not in _compiled:
        _compiled[path] = Transducer(path)
    return _compiled[path]


def chunked(texts: pa.Array, chunk: int) -> tuple[pa.Array, np.ndarray, np.ndarray]:
    """(chunks, the text of each, whether it is the first one of its text); a text's chunks in order."""
    sizes = pc.utf8_length(texts).to_numpy(zero_copy_only=False)
    long = np.flatnonzero(sizes > chunk)
    if not len(long):
        return texts, np.arange(len(texts)), np.ones(len(texts), dtype=bool)
    short = np.flatnonzero(sizes <= chunk)
    cut, owner = [], []
    for i in long.tolist():
        text = texts[i].as_py()
        mine = [text[at : at + chunk] for at in range(0, len(text), chunk)]
        cut += mine
        owner += [i] * len(mine)
    owner = np.concatenate([short, np.array(owner, dtype=np.int64)])
    return pa.concat_arrays([texts.take(pa.array(short)), pa.array(cut, pa.large_string())]), owner, np.concatenate([[True], owner[1:] != owner[:-1]])


def chunk_maps(t: Transducer, chunks: pa.Array, first: np.ndarray, alone: np.ndarray) -> tuple[np.ndarray, list[StateMap | None]]:
    """(tokens that each chunk gives whatever its entry, the maps of all chunks that aren't ``alone`` in their text). A text's
    first chunk has a space before it, and is entered at the begin."""
    offsets, codes, distinct = common.split_units(chunks)
    n = len(chunks)
    row = np.repeat(np.arange(n), np.diff(offsets))
    word = np.flatnonzero(~pc.equal(pc.binary_length(distinct), 0).to_numpy(zero_copy_only=False)[codes])
    at = row[word]
    begins = np.concatenate([[True], at[1:] != at[:-1]]) if len(word) else np.zeros(0, dtype=bool)
    before = np.concatenate([[0], word[:-1]]) if len(word) else word
    marks = np.where(begins, word - offsets[at] + first[at], word - before)
    head = begins & ~first[at]  # depends on the entry
    # spaces at the end; a chunk of nothing else depends on the entry too, unless it is the first
    last = np.full(n, -1, dtype=np.int64)
    last[at] = word
    ending = np.where(last >= 0, offsets[1:] - 1 - last, 0)
    ending = np.where((last < 0) & first, offsets[1:] - offsets[:-1] - 1 + 1, ending)
    full = pc.binary_length(chunks).to_numpy(zero_copy_only=False) > 0
    ending[~full] = 0
    # each distinct (number of spaces, unit) once
    inner = np.flatnonzero(~head)
    key = marks[inner] * max(1, len(distinct)) + codes[word[inner]]
    pairs, back = np.unique(key, return_inverse=True)
    per = t.count_units(distinct.take(pa.array(pairs % max(1, len(distinct)))), pairs // max(1, len(distinct))) if len(pairs) else np.zeros(0, np.int64)
    gain = np.bincount(at[inner], weights=per[back], minlength=n).astype(np.int64)
    some = np.flatnonzero(ending)
    gain[some] += np.array([t.spaces(m)[1] for m in ending[some].tolist()], dtype=np.int64)
    maps: list[StateMap | None] = [None] * n
    lone = np.concatenate([[0], np.cumsum(np.bincount(at, minlength=n))])
    for i in np.flatnonzero(~alone).tolist():
        a, b = int(lone[i]), int(lone[i + 1])  # the chunk's words
        unit = lambda w: distinct[int(codes[word[w]])].as_py()  # noqa: E731, B023
        lead = () if first[i] else (" " * int(marks[a]) + unit(a),) if b > a else (" " * int(offsets[i + 1] - offsets[i] - 1),)
        if ending[i]:
            to = t.spaces(int(ending[i]))[0]
        elif b - a > (0 if first[i] else 1):
            to = t.run(unit(b - 1), t.spaces(int(marks[b - 1]))[0])[0]
        else:
            to = None
        maps[i] = StateMap(lead, to, int(gain[i]))
    return gain, maps


def count_batch(t: Transducer, texts: pa.Array, chunk: int = CHUNK) -> np.ndarray:
    """Tokens of each text of a batch: the maps of its chunks, composed and entered at the begin."""
    if not len(texts):
        return np.zeros(0, np.int64)
    chunks, owner, first = chunked(pc.replace_substring(texts, MARK, " "), chunk)  # the mark itself is a space to the model
    alone = first & np.concatenate([first[1:], [True]])
    gain, maps = chunk_maps(t, chunks, first, alone)
    total = np.zeros(len(texts), dtype=np.int64)
    total[owner[alone]] = gain[alone]
    many = np.flatnonzero(~alone)
    for run in np.split(many, np.flatnonzero(first[many])[1:]) if len(many) else []:
        total[owner[run[0]]] = scan(t, [maps[i] for i in run.tolist()])(t, t.start)[1]
    return total


def token_counts(docs: DataFrame, model: str = "piece_bpe_32k.model", limit: int = 4096) -> DataFrame:
    """(doc_id, n_bytes, n_tokens, over_limit) of every whole text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = transducer(common.vocabulary_path(model))
        for part in common.pieces(batches):
            texts = common.texts_of(part.column("text"))
            n = count_batch(t, texts)
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), pc.binary_length(texts).cast(pa.int64()), pa.array(n), pa.array(n > limit)], ["doc_id", "n_bytes", "n_tokens", "over_limit"])

    docs = common.bound_batches(docs)
    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, "doc_id bigint, n_bytes bigint, n_tokens bigint, over_limit boolean")
