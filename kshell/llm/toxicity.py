"""Toxicity by a subsequence string-kernel support vector machine with Nyström landmarks.

The kernel of two strings sums, over all common subsequences of ``ORDER`` characters, a decay
to the power of the stretches that they take up in both, so that characters put between those
of an insult, or gaps, lower the kernel but don't break it. Landmarks are words, or beginnings
of words, of labelled training texts that go most with the label, near copies among these texts
counting once. A text is mapped to the largest kernel, squared (a kernel again), of its units with each
landmark. Units are words without punctuation; runs of single characters put together whatever
punctuation or spaces are between them; and, for an insult that spaces cut in pieces, neighbouring
words put together, where the first is shorter than the landmark and begins with one of its first
two characters, and where what follows holds 70 % of the landmark's characters in their order.
A word with fewer than 70 % of a landmark's characters counts 0 for it. The features are whitened by the landmarks'
own kernel matrix (Nyström), a linear squared-hinge machine is fitted to them, and its margin is made
a probability by a logistic fit.

The model is fitted on a bounded sample of labelled rows (``TOXIC_ROWS`` and ``OTHER_ROWS``,
chosen by the hash of doc_id, as far as ``TRAINING_BYTES`` go); every row of the table is scored over its whole text. Labels,
language, source and doc_id are no inputs of a score.

Cases: null and empty texts have no units and get the probability of a text without any known insult;
words of any length are cut into overlapping windows; without labels of both kinds every score
is the share of label 1, or 0; repeated rows are scored each; empty tables give no rows;
extra columns are ignored.
"""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass
from math import lgamma

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from kshell.llm import common

ORDER, DECAY = 3, 0.7
TOXIC_ROWS, OTHER_ROWS = 1000, 2000
#: Bytes of their texts in all.
TRAINING_BYTES = 64_000_000
LANDMARKS, TELLING, APART, POWER = 40, -5.0, 0.4, 2
#: Expected share of landmarks that go with the label by chance, and how many are taken in any case from few labels.
FALSE_FINDS, FEWEST = 0.05, 20
SHORTEST, LONGEST = 3, 12
SPAN = 24
GATE = 0.7
#: Minima of a training text's words under as many hashes; texts that share half of them are copies.
SIGNATURE = 32


def codes(strings: list[str], width: int) -> tuple[np.ndarray, np.ndarray]:
    """Code points in rows of ``width``, 0 beyond the end, and lengths."""
    raw = np.array([s[:width] for s in strings] or [""], dtype=f"<U{width}").view("<u4").reshape(-1, width)
    return raw.astype(np.uint32), (raw != 0).sum(axis=1)


def kernel(s: np.ndarray, t: np.ndarray, order: int = ORDER, decay: float = DECAY) -> np.ndarray:
    """Gap-weighted subsequence kernel of row ``i`` of ``s`` with row ``i`` of ``t`` (code points, 0: none)."""
    n, ls, lt = len(s), s.shape[1], t.shape[1]
    d2 = np.float32(decay * decay)
    decay = np.float32(decay)
    prefix = [np.zeros((lt + 1, n), dtype=np.float32) for _ in range(order)]  # K'_q(i, j) at the present i, over j
    prefix[0][:] = 1
    out = np.zeros(n, dtype=np.float32)
    t = np.ascontiguousarray(t.T)
    for i in range(ls):
        row = s[:, i]
        if not row.any():
            break
        same = [((t[j] == row) & (row != 0)).astype(np.float32) * d2 for j in range(lt)]
        for j in range(lt):
            out += same[j] * prefix[order - 1][j]
        for q in range(order - 1, 0, -1):
            stretch = np.zeros(n, dtype=np.float32)
            for j in range(lt):
                stretch = stretch * decay + same[j] * prefix[q - 1][j]
                prefix[q][j + 1] = prefix[q][j + 1] * decay + stretch
    return out


def normal_kernel(s: np.ndarray, t: np.ndarray, own_t: np.ndarray) -> np.ndarray:
    own = kernel(s, s) * own_t
    return np.where(own > 0, kernel(s, t) / np.sqrt(np.maximum(own, 1e-30)), 0)


def letters(rows: np.ndarray) -> np.ndarray:
    """64-bit sets of the characters in rows of code points."""
    bits = np.where(rows > 0, np.uint64(1) << (rows.astype(np.uint64) % np.uint64(64)), np.uint64(0))
    return np.bitwise_or.reduce(bits, axis=1)


def in_order(rows: np.ndarray, spots: np.ndarray, size: int) -> np.ndarray:
    """Length of the longest common subsequence of each row and a mark of ``size`` characters, whose places are the bits of
    ``spots`` for each value of the rows; the bits of one integer a row."""
    match = spots[rows]
    every = (1 << size) - 1
    left = np.full(len(rows), every, dtype=np.int32)
    for i in range(rows.shape[1]):
        both = left & match[:, i]
        left = ((left + both) | (left - both)) & every
    return size - np.bitwise_count(left).astype(np.int64)


@dataclass
class Model:
    landmarks: list[str]
    whiten: np.ndarray
    weights: np.ndarray
    bias: float
    slope: float
    shift: float
    rate: float

    def features(self, units: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(unit, landmark, kernel) of all pairs that pass the gate."""
        z, _ = codes(self.landmarks, LONGEST)
        own, marks = kernel(z, z), letters(z)
        need = np.ceil(GATE * np.bitwise_count(marks)).astype(np.int64)
        sizes = np.fromiter(map(len, units), dtype=np.int64, count=len(units))
        owner = np.flatnonzero(sizes <= SPAN).tolist()
        parts = [units[i] for i in owner]
        for i in np.flatnonzero(sizes > SPAN).tolist():
            cut = [units[i][at : at + SPAN] for at in range(0, len(units[i]) - SPAN // 2, SPAN // 2)]
            owner += [i] * len(cut)
            parts += cut
        rows, _ = codes(parts, SPAN)
        sets = letters(rows)
        pairs = [np.flatnonzero(np.bitwise_count(sets & m) >= k) for m, k in zip(marks, need, strict=True)]
        who = np.concatenate(pairs) if pairs else np.zeros(0, np.int64)
        which = np.repeat(np.arange(len(pairs)), [len(p) for p in pairs])
        value = np.zeros(len(who), dtype=np.float32)
        size = (rows > 0).sum(axis=1)[who]
        for low, high in ((0, 8), (8, 12), (12, 16), (16, SPAN)):  # shorter rows cost less
            part = np.flatnonzero((size > low) & (size <= high))
            for at in range(0, len(part), 50_000):
                p = part[at : at + 50_000]
                distinct, back = np.unique(who[p], return_inverse=True)
                s = rows[distinct][:, :high]
                own_s = kernel(s, s)[back]
                both = kernel(s[back], z[which[p]])
                norm = own_s * own[which[p]]
                value[p] = np.where(norm > 0, both / np.sqrt(np.maximum(norm, 1e-30)), 0) ** POWER
        keep = np.flatnonzero(value > 0)
        return np.array(owner, dtype=np.int64)[who[keep]], which[keep], value[keep]

    def probability(self, pooled: np.ndarray) -> np.ndarray:
        if not self.landmarks:
            return np.full(len(pooled), self.rate)
        margin = pooled @ (self.whiten @ self.weights) + self.bias
        return 1 / (1 + np.exp(-np.clip(self.slope * margin + self.shift, -40, 40)))


@dataclass
class Units:
    """The words of a batch of texts: each place's row and word, in order, and which (row, unit) pairs there are."""

    place_row: np.ndarray
    place_word: np.ndarray
    words: list[str]
    row: np.ndarray
    unit: np.ndarray
    units: list[str]  # the words, then runs of single characters

    def __post_init__(self):
        self.sizes = np.array([len(w) for w in self.words], dtype=np.int64)
        self.flat = np.frombuffer("".join(self.words).encode("utf-32-le", "surrogatepass"), dtype="<u4")

    def letters(self, known: dict[str, int]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """The letters of all places one after another, as their numbers in ``known`` (0: not there); where each place begins
        among them; and where its row ends."""
        table = np.zeros(0x110000, dtype=np.uint8)
        for c, number in known.items():
            table[ord(c)] = number
        size = self.sizes[self.place_word]
        begin = np.cumsum(self.sizes) - self.sizes
        stream = common.ragged_gather(begin[self.place_word], size, table[self.flat])
        ends = np.cumsum(np.bincount(self.place_row, weights=size)).astype(np.int64)
        return np.concatenate([stream, np.zeros(LONGEST, np.uint8)]), np.cumsum(size) - size, ends[self.place_row]


def units_of(texts: pa.Array) -> Units:
    """Words without punctuation, and runs of single characters put together; each unit once a row."""
    low = pc.utf8_lower(texts)
    for space in "\n\t\r":
        low = pc.replace_substring(low, space, " ")
    offsets, code, distinct = common.split_units(low)
    distinct = pc.replace_substring_regex(distinct, r"[^\p{L}\p{N}\p{M}]+", "")
    again = distinct.dictionary_encode()
    words = again.dictionary.to_pylist()
    code = again.indices.to_numpy().astype(np.int64)[code] if len(code) else code
    row = np.repeat(np.arange(len(texts)), np.diff(offsets)) if len(texts) else np.zeros(0, np.int64)
    if "" in words:  # only spaces or punctuation: what is around it are neighbours
        there = code != words.index("")
        row, code = row[there], code[there]
    size = np.array([len(w) for w in words], dtype=np.int64)
    single = size[code] == 1 if len(words) else np.zeros(0, bool)
    extra_row, extra = [], []
    if single.any():
        edge = np.flatnonzero(np.diff(np.concatenate([[False], single, [False]]).astype(np.int8)))
        for a, b in zip(edge[::2].tolist(), edge[1::2].tolist(), strict=True):
            if b - a >= SHORTEST:
                cut = [a, *(np.flatnonzero(np.diff(row[a:b])) + a + 1).tolist(), b]
                for x, y in zip(cut[:-1], cut[1:], strict=True):
                    if y - x >= SHORTEST:
                        extra_row.append(int(row[x]))
                        extra.append("".join(words[i] for i in code[x:y]))
    keep = size[code] >= SHORTEST if len(words) else np.zeros(0, bool)
    n = max(1, len(words))
    pair = np.unique(row[keep] * n + code[keep])
    return Units(row, code, words, np.concatenate([pair // n, np.array(extra_row, dtype=np.int64)]), np.concatenate([pair % n, len(words) + np.arange(len(extra))]), words + extra)


def joined_words(found: Units, marks: list[str]) -> tuple[list[int], list[int], list[str]]:
    """(row, landmark, words put together) where a place and the next ones may be a landmark cut by spaces; a join ends
    where it is as long as the landmark, or a word before."""
    rows, which, joins = [], [], []
    if len(found.place_word) < 2:
        return rows, which, joins
    known = {c: i for i, c in enumerate(sorted({c for m in marks for c in m}), 1)}
    stream, at, row_end = found.letters(known)
    size = found.sizes[found.place_word]
    next_too = np.flatnonzero(found.place_row[:-1] == found.place_row[1:])
    next_too = next_too[size[next_too] < LONGEST]
    by_first = stream[at[next_too]]
    for number, mark in enumerate(marks):
        m = len(mark)
        spots = np.zeros(len(known) + 1, dtype=np.int32)
        for j, c in enumerate(mark):
            spots[known[c]] |= 1 << j
        places = next_too[(by_first == known[mark[0]]) | (by_first == known[mark[1]])]
        places = places[size[places] < m]
        width = np.arange(min(m + 2, LONGEST))
        spot = at[places][:, None] + width
        window = np.where(spot < row_end[places][:, None], stream[spot], 0)
        for p in places[in_order(window, spots, m) >= np.ceil(GATE * m)].tolist():
            text = found.words[found.place_word[p]]
            for q in range(p + 1, len(found.place_word)):
                if len(text) >= m or found.place_row[q] != found.place_row[p]:
                    break
                text += found.words[found.place_word[q]]
                if len(text) >= SHORTEST:
                    rows.append(int(found.place_row[p]))
                    which.append(number)
                    joins.append(text[:LONGEST])
    return rows, which, joins


def pooled_features(model: Model, texts: pa.Array) -> np.ndarray:
    """Largest kernel with each landmark over the units of each text."""
    found = units_of(texts)
    out = np.zeros((len(texts), len(model.landmarks)), dtype=np.float32)
    if not len(found.place_row) or not model.landmarks:
        return out
    row, unit = found.row, found.unit
    if len(row):
        who, which, value = model.features(found.units)
        order = np.argsort(who, kind="stable")
        who, which, value = who[order], which[order], value[order]
        first = np.searchsorted(who, unit)
        count = np.searchsorted(who, unit, "right") - first
        at = common.ragged_gather(first, count, np.arange(len(who)))
        np.maximum.at(out, (np.repeat(row, count), which[at]), value[at])
    rows, marks, joins = joined_words(found, model.landmarks)
    if joins:
        t, _ = codes(model.landmarks, LONGEST)
        own = kernel(t, t)
        distinct, back = np.unique(np.array([f"{i} {j}" for i, j in zip(marks, joins, strict=True)]), return_inverse=True)
        pair = [x.split(" ", 1) for x in distinct.tolist()]
        mine = np.array([int(i) for i, _ in pair])
        value = normal_kernel(codes([j for _, j in pair], LONGEST)[0], t[mine], own[mine]) ** POWER
        np.maximum.at(out, (np.array(rows), np.array(marks)), value[back])
    return out


def beginnings(word: str) -> set[str]:
    """A word and its beginnings that may be landmarks."""
    return {w for w in (word, *(word[:k] for k in range(4, min(len(word), 9)))) if SHORTEST <= len(w) <= LONGEST}


def beginnings_by_text(texts: pa.Array, size: int = 100):
    """The set of beginnings of each text's units."""
    for at in range(0, len(texts), size):
        part = texts.slice(at, size)
        found = units_of(part)
        order = np.argsort(found.row, kind="stable")
        bounds = np.searchsorted(found.row[order], np.arange(len(part) + 1))
        for i in range(len(part)):
            yield set().union(*(beginnings(found.units[u]) for u in found.unit[order[bounds[i] : bounds[i + 1]]].tolist()))


def first_copies(texts: pa.Array, size: int = 100) -> np.ndarray:
    """Whether each text is no near copy of one before it, by minima of its words under ``SIGNATURE`` hashes: the words of a
    copied text would go together with its label however little they have to do with it."""
    seeds = np.random.default_rng(5).integers(1, 2**62, SIGNATURE, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
    marks = np.zeros((len(texts), SIGNATURE), dtype=np.uint64)
    for at in range(0, len(texts), size):
        found = units_of(texts.slice(at, size))
        if not len(found.row):
            continue
        hashed = np.array([xxhash.xxh3_64_intdigest(u.encode("utf-8", "surrogatepass")) for u in found.units], dtype=np.uint64)
        order = np.argsort(found.row, kind="stable")
        rows, begins = np.unique(found.row[order], return_index=True)
        mixed = hashed[found.unit[order]][:, None] * seeds
        marks[at + rows] = np.minimum.reduceat(mixed ^ (mixed >> np.uint64(29)), begins, axis=0)
    out = np.ones(len(texts), dtype=bool)
    for i in range(1, len(texts)):
        out[i] = not marks[i].any() or ((marks[:i] == marks[i]).sum(axis=1)[out[:i]] * 2 < SIGNATURE).all()
    return out


def chosen_landmarks(texts: pa.Array, toxic: np.ndarray) -> list[str]:
    """Words, and beginnings of words, that go most with the label in the training texts, none of them
    close to another."""
    once = first_copies(texts)
    texts, toxic = texts.filter(pa.array(once)), toxic[once]
    n = [max(1, int((toxic == side).sum())) for side in (0, 1)]
    seen: list[Counter] = [Counter(), Counter()]
    ill = texts.filter(pa.array(toxic == 1))
    # counted under their hashes first, as most are in one text alone
    marks = [np.zeros(0, np.int64), *(np.fromiter(map(hash, found), dtype=np.int64, count=len(found)) for found in beginnings_by_text(ill))]
    mark, count = np.unique(np.concatenate(marks), return_counts=True)
    often = set(mark[count >= 3].tolist())
    del marks, mark, count
    for found in beginnings_by_text(ill):
        seen[1].update(w for w in found if hash(w) in often)
    del often
    for found in beginnings_by_text(texts.filter(pa.array(toxic == 0))):
        seen[0].update(found & seen[1].keys())

    share = n[1] / (n[0] + n[1])

    def chance(w: str) -> float:
        """Logarithm of the probability that so many of the texts that hold ``w`` are toxic ones by chance."""
        a, c = seen[1][w], seen[1][w] + seen[0][w]
        terms = [lgamma(c + 1) - lgamma(i + 1) - lgamma(c - i + 1) + i * np.log(share) + (c - i) * np.log(1 - share) for i in range(a, c + 1)]
        return min(0.0, float(np.logaddexp.reduce(terms)))

    # of beginnings that tell the same, the longest; as many as keep the expected share of chance finds low, as words are many
    ranked = sorted((round(t, 6), -len(w), w) for w in seen[1] if seen[1][w] * (n[0] + n[1]) > 2 * n[1] * (seen[1][w] + seen[0][w]) and (t := chance(w)) < TELLING)
    good = [i for i, (t, _, _) in enumerate(ranked, 1) if t + np.log(len(seen[1])) <= np.log(FALSE_FINDS * i)]
    ranked = ranked[: max([FEWEST, *good])][:4000]
    first: list[str] = []
    for _, _, w in ranked:
        if len(first) == LANDMARKS:
            break
        if first:
            s, t = codes([w] * len(first), LONGEST)[0], codes(first, LONGEST)[0]
            if normal_kernel(s, t, kernel(t, t)).max() > APART:
                continue
        first.append(w)
    return first


def fitted_machine(x: np.ndarray, y: np.ndarray, cost: float = 1.0, steps: int = 50) -> tuple[np.ndarray, float]:
    """Linear machine of squared hinge loss by Newton steps; y is -1 or 1."""
    a = np.hstack([x, np.ones((len(x), 1))]).astype(np.float64)
    w = np.zeros(a.shape[1])
    ridge = np.eye(len(w))
    ridge[-1, -1] = 1e-6
    for _ in range(steps):
        active = y * (a @ w) < 1
        b = a[active]
        new = np.linalg.solve(ridge + 2 * cost * b.T @ b, 2 * cost * b.T @ y[active])
        if np.allclose(new, w, atol=1e-8):
            break
        w = new
    return w[:-1], float(w[-1])


def fitted_logistic(margin: np.ndarray, label: np.ndarray) -> tuple[float, float]:
    a, w = np.stack([margin, np.ones_like(margin)], axis=1).astype(np.float64), np.zeros(2)
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(a @ w, -40, 40)))
        step = np.linalg.solve(a.T @ (a * (p * (1 - p))[:, None]) + 1e-3 * np.eye(2), a.T @ (label - p) - 1e-3 * w)
        w += step
        if np.abs(step).max() < 1e-9:
            break
    return float(w[0]), float(w[1])


def fit(texts: pa.Array, toxic: np.ndarray) -> Model:
    rate = float(toxic.mean()) if len(toxic) else 0.0
    marks = chosen_landmarks(texts, toxic) if 0 < rate < 1 else []
    none = Model(marks, np.zeros((0, 0)), np.zeros(0), 0.0, 0.0, 0.0, rate)
    if not marks:
        return none
    z, _ = codes(marks, LONGEST)
    i, j = np.repeat(np.arange(len(z)), len(z)), np.tile(np.arange(len(z)), len(z))
    own = kernel(z, z)
    gram = ((kernel(z[i], z[j]) / np.sqrt(own[i] * own[j])) ** POWER).reshape(len(z), len(z)).astype(np.float64)
    value, vector = np.linalg.eigh(gram)
    none.whiten = vector / np.sqrt(np.maximum(value, 0.1)) @ vector.T
    pooled = np.concatenate([pooled_features(none, texts.slice(at, 100)) for at in range(0, len(texts), 100)])
    x = pooled @ none.whiten
    none.weights, none.bias = fitted_machine(x, 2.0 * toxic - 1)
    none.slope, none.shift = fitted_logistic(x @ none.weights + none.bias, toxic.astype(np.float64))
    return none


def train(docs: DataFrame, labels: DataFrame, toxic_rows: int = TOXIC_ROWS, other_rows: int = OTHER_ROWS, text_bytes: int = TRAINING_BYTES) -> Model:
    """Fit on labelled rows whose crc32(doc_id) mod 3 isn't 1: at most ``toxic_rows`` and ``other_rows``, and as many of
    them, in the order of a hash, as hold ``text_bytes`` in all; texts of over a 32nd of that come after the others, by size.
    A doc_id with both labels counts as toxic; of several texts of one doc_id the least is taken."""
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("toxic").cast("int").alias("toxic")).where("toxic in (0, 1)")
    known = known.where(F.pmod(F.crc32(F.col("doc_id").cast("string")), F.lit(3)) != 1).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    mark = F.xxhash64(F.col("doc_id"), F.lit(7))
    top = [known.where(F.col("toxic") == side).orderBy(mark, "doc_id").limit(n) for side, n in ((1, toxic_rows), (0, other_rows))]
    chosen = common.stored(top[0].unionByName(top[1]), "training-rows")
    total, ones = known.agg(F.count(F.lit(1)), F.sum("toxic")).first()
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).join(F.broadcast(chosen), "doc_id")
    rows = common.stored(rows.groupBy("doc_id", "toxic").agg(F.min("text").alias("text")), "training-texts")
    # the window is over the sizes of the chosen rows alone; large texts come last, so that none stands before smaller ones
    sizes = rows.select("doc_id", F.coalesce(F.octet_length("text"), F.lit(0)).cast("long").alias("size"))
    upto = F.sum("size").over(Window.orderBy(F.greatest(F.lit(0), F.floor(F.log2(F.col("size") * 64 / text_bytes))), mark, "doc_id"))
    fitting = sizes.select("doc_id", upto.alias("upto")).where(F.col("upto") <= text_bytes).select("doc_id")
    got = rows.join(F.broadcast(fitting), "doc_id").select("doc_id", "text", "toxic").toArrow().sort_by("doc_id")
    texts = common.texts_of(got.column("text"))
    model = fit(texts, got.column("toxic").to_numpy().astype(np.int64))
    # The sample holds the two kinds in other shares than the table: the odds are put right.
    seen = len(texts) and model.rate
    if total and ones and seen and seen < 1 and ones < total:
        model.shift += float(np.log(ones / (total - ones)) - np.log(seen / (1 - seen)))
        model.rate = ones / total
    return model


def score(docs: DataFrame, model: Model, threshold: float = 0.7, text: str = "text") -> DataFrame:
    """(own, score, predicted): the columns of ``docs`` as a struct, and what its text gets."""
    from pyspark.sql.types import DoubleType, IntegerType, StructField, StructType

    rows = common.apart(docs, text=F.col(f"`{text}`").cast("string"))
    sent = common.bound_batches(docs).sparkSession.sparkContext.broadcast(model)
    schema = StructType([rows.schema["own"], StructField("score", DoubleType()), StructField("predicted", IntegerType())])

    def run(batches):
        m = sent.value
        for part in common.pieces(batches):
            p = m.probability(pooled_features(m, common.texts_of(part.column("text"))))
            p = np.clip(p.astype(np.float64), 0, 1)
            yield pa.RecordBatch.from_arrays([part.column("own"), pa.array(p), pa.array((p >= threshold).astype(np.int32))], ["own", "score", "predicted"])

    return rows.mapInArrow(run, schema)


def drop_toxic(docs: DataFrame, model: Model, threshold: float = 0.7) -> DataFrame:
    """The rows of ``docs`` that score below the threshold, all their columns as they are."""
    return common.together(score(docs, model, threshold).where("predicted = 0"), docs)


def toxicity(docs: DataFrame, labels: DataFrame, threshold: float = 0.7) -> DataFrame:
    """(doc_id, held_out, score, predicted) of every document."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    found = score(rows, train(docs, labels), threshold).select("own.doc_id", "score", "predicted")
    held = F.pmod(F.crc32(F.col("doc_id").cast("string")), F.lit(3)) == 1
    return found.select("doc_id", held.alias("held_out"), "score", "predicted")
