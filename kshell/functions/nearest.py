"""Nearest vectors by cosine, block against block."""

from __future__ import annotations

import numpy as np
import pyarrow as pa

#: Scores that are held at once, how far below the last of the best a product may lie and still be scored exactly (more than
#: a unit of the sixth digit), and runs of scores, for each of the best, whose greatest ones bound it from below.
SCORES, SLACK, RUNS = 1 << 21, 2e-6, 16
_INT = np.iinfo(np.int64)


def _rows(column: pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """(vectors as doubles, zeros for null ones; which are null)."""
    column = column.combine_chunks()
    null = column.is_null().to_numpy(zero_copy_only=False)
    there = column.drop_null()
    widths = np.unique(there.value_lengths().to_numpy(zero_copy_only=False))
    if len(widths) > 1 or there.flatten().null_count:
        raise ValueError("vectors must be of one length, without nulls")
    out = np.zeros((len(column), int(widths[0]) if len(widths) else 0))
    out[~null] = there.flatten().to_numpy(zero_copy_only=False).astype(float).reshape(len(there), out.shape[1])
    return out, null


def _in_turn(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Products summed from the first coordinate to the last, so that no sum depends on a library's order. Coordinates are rows."""
    out = np.zeros(x.shape[1])
    for a, b in zip(x, y, strict=True):
        out += a * b
    return out


def micros(s: np.ndarray) -> np.ndarray:
    """Scores in millionths, halves away from zero; not a number comes first."""
    q = np.abs(s * 1e6)
    low = np.floor(q)
    with np.errstate(invalid="ignore"):
        out = (np.sign(s) * (low + (q - low >= 0.5))).astype(np.int64)
    return np.where(np.isnan(s), _INT.max, out)


def _plain(x: np.ndarray, norm: np.ndarray) -> bool:
    """Whether single precision holds all vectors of length one: none too short or too long for it, zeros apart."""
    return bool((((norm > 1e-100) & (norm < 1e100)) | ~x.any(axis=1)).all())


def _last_of_best(s: np.ndarray, n: int) -> np.ndarray:
    """At most the ``n``-th greatest score of each row: that of the greatest scores of runs of columns."""
    m = s.shape[1]
    width = max(1, m // (RUNS * n))
    whole = m // width * width
    tops = s[:, :whole].reshape(len(s), -1, width).max(axis=2)
    if tops.shape[1] < n or m <= n:
        return np.full(len(s), -np.inf, s.dtype)
    return np.partition(tops, tops.shape[1] - n, axis=1)[:, tops.shape[1] - n]


def nearest(left: pa.Table, right: pa.Table, n: int) -> pa.Table:
    """(a, b, s): for each vector of ``left`` (id, e) the ``n`` best of ``right`` with another id, by score in millionths, then
    id. A product of matrices finds those that may be among them, ties included; these are scored exactly."""
    x, x_null = _rows(left.column("e"))
    y, y_null = _rows(right.column("e"))
    if not x.shape[1] or not y.shape[1]:  # a side is empty or has null vectors alone
        x, y = np.zeros((left.num_rows, 0)), np.zeros((right.num_rows, 0))
    ids = [t.column("id").combine_chunks() for t in (left, right)]
    codes = np.unique(np.concatenate([i.to_numpy(zero_copy_only=False) for i in ids]), return_inverse=True)[1]
    me, it = codes[: len(x)], codes[len(x) :]
    xt, yt = np.ascontiguousarray(x.T), np.ascontiguousarray(y.T)
    x_norm, y_norm = np.sqrt(_in_turn(xt, xt)), np.sqrt(_in_turn(yt, yt))
    found, m, slack, kind = [], len(y), SLACK, float
    if _plain(x, x_norm) and _plain(y, y_norm):  # half the work; the slack then covers the greatest error of either product
        slack, kind = SLACK + 4 * (x.shape[1] + 4) * float(np.finfo(np.float32).eps), np.float32
    step = max(1, SCORES // max(1, m))
    with np.errstate(divide="ignore", invalid="ignore", over="ignore"):
        if kind is float:
            ones, others = x, yt
        else:
            ones, others = (x / np.where(x_norm, x_norm, 1)[:, None]).astype(kind), np.ascontiguousarray((yt / np.where(y_norm, y_norm, 1)).astype(kind))
        x_zero, y_zero, both = x_norm == 0, np.flatnonzero(y_norm == 0), np.isin(me, it)
        for at in range(0, len(x), step):
            some = slice(at, at + step)
            s = ones[some] @ others
            if kind is float:
                s /= x_norm[some, None] * y_norm
                s[np.isnan(s)] = np.inf
            else:
                s[x_zero[some]] = np.inf
                s[:, y_zero] = np.inf
            s[x_null[some]] = -np.inf
            s[:, y_null] = -np.inf
            own = np.flatnonzero(both[some])
            if len(own):
                s[own] = np.where(me[some][own, None] == it, -np.inf, s[own])
            row, col = np.nonzero(s >= (_last_of_best(s, n) - kind(slack))[:, None])
            other = me[some][row] != it[col]
            row, col = row[other], col[other]
            row += at
            score = micros(_in_turn(xt[:, row], yt[:, col]) / (x_norm[row] * y_norm[col]))
            score[x_null[row] | y_null[col]] = _INT.min
            order = np.lexsort((it[col], ~score, row))
            row, col, score = row[order], col[order], score[order]
            first = np.concatenate([[True], row[1:] != row[:-1]])[: len(row)]
            starts = np.flatnonzero(first)
            place = np.arange(len(row)) - np.repeat(starts, np.diff([*starts, len(row)]))
            keep = place < n
            found.append((row[keep], col[keep], score[keep]))
    row, col, score = (np.concatenate(c) if found else np.zeros(0, np.int64) for c in (zip(*found, strict=True) if found else [()] * 3))
    return pa.table({"a": ids[0].take(pa.array(row)), "b": ids[1].take(pa.array(col)), "s": pa.array(score, pa.int64())})
