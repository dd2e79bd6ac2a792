"""Transformation costs of many pairs at once, on Arrow arrays.

The native fold of similarity.transform_cost is interpreted cell by cell; here
a batch of pairs goes through the same programme together, one cell of all
pairs at a time, and each distinct pair of tokens is compared once. The two are
held against each other in the tests.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from refmatch.shipping import map_arrow
from refmatch.spec import MatchSpec

#: Token pairs that are compared in one step.
STEP = 1 << 17


def _lists(column: pa.Array) -> tuple[np.ndarray, np.ndarray, pa.Array, np.ndarray]:
    """Pair number, column, token and weight of every token of a list column."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    offsets = column.offsets.to_numpy()
    items = column.values.slice(int(offsets[0]), int(offsets[-1] - offsets[0]))
    pair = np.repeat(np.arange(len(column)), np.diff(offsets))
    return pair, items.field("col").to_numpy(zero_copy_only=False), items.field("token"), items.field("w").to_numpy(zero_copy_only=False)


def edit_distances(left: np.ndarray, right: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Edit distance of rows a[i], b[i]: code points padded with 0, and their lengths."""
    width = right.shape[1]
    ramp = np.arange(width + 1, dtype=np.int32)
    row = np.broadcast_to(ramp, (len(left), width + 1)).copy()
    out = row[np.arange(len(left)), b].copy()
    for i in range(left.shape[1]):
        best = np.minimum(row[:, 1:] + 1, row[:, :-1] + (left[:, i : i + 1] != right))
        row = np.concatenate([np.full((len(left), 1), i + 1, dtype=np.int32), best], axis=1)
        row = np.minimum.accumulate(row - ramp, axis=1) + ramp
        done = a == i + 1
        out[done] = row[done, b[done]]
    return out


def normed_distances(words: np.ndarray, x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Edit distance by the longer length, of pairs of word numbers; shorter words go through smaller tables."""
    sizes = np.array([len(w) for w in words], dtype=np.int64)
    out = np.zeros(len(x))
    longest = np.maximum(np.maximum(sizes[x], sizes[y]), 1)
    level = np.ceil(np.log2(longest)).astype(int)
    for k in np.unique(level):
        rows = np.flatnonzero((level == k) & (x != y))
        most = 1 << int(k)
        for s in range(0, len(rows), max(1, STEP * 8 // most)):
            own = rows[s : s + max(1, STEP * 8 // most)]
            left, right = (np.array(words[z[own]], dtype=f"U{most}").view(np.uint32).reshape(len(own), most) for z in (x, y))
            out[own] = edit_distances(left, right, sizes[x[own]], sizes[y[own]]) / longest[own]
    return out


def _padded(pair: np.ndarray, word: np.ndarray, w: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Matrices of words (-1 for none) and weights, a row for each pair, and the row lengths."""
    size = np.bincount(pair, minlength=n)
    place = np.arange(len(pair)) - np.repeat(np.cumsum(size) - size, size)
    words, weights = np.full((n, int(size.max(initial=0))), -1, dtype=np.int64), np.zeros((n, int(size.max(initial=0))))
    words[pair, place], weights[pair, place] = word, w
    return words, weights, size


def column_costs(a: np.ndarray, wa: np.ndarray, na: np.ndarray, b: np.ndarray, wb: np.ndarray, nb: np.ndarray, words: np.ndarray, c_ins: float, transposition: str | float | None) -> np.ndarray:
    n, m, k = len(a), a.shape[1], b.shape[1]
    key = a[:, :, None] * len(words) + b[:, None, :]
    some = (a[:, :, None] >= 0) & (b[:, None, :] >= 0)
    found, back = np.unique(key[some], return_inverse=True)
    far = np.ones((n, m, k))
    far[some] = normed_distances(words, found // max(len(words), 1), found % max(len(words), 1))[back]
    row = np.concatenate([np.zeros((n, 1)), np.cumsum(c_ins * wb, axis=1)], axis=1)
    before = row
    for i in range(m):
        w = wa[:, i]
        new = np.empty_like(row)
        new[:, 0] = row[:, 0] + w
        for j in range(k):
            cell = np.minimum(np.minimum(row[:, j + 1] + w, row[:, j] + far[:, i, j] * w), new[:, j] + c_ins * wb[:, j])
            if transposition is not None and i and j:
                w0 = wa[:, i - 1]
                price = {"avg": (w0 + w) / 2, "min": np.minimum(w0, w), "max": np.maximum(w0, w)}.get(transposition) if isinstance(transposition, str) else float(transposition)
                crossed = (a[:, i] == b[:, j - 1]) & (a[:, i - 1] == b[:, j]) & (a[:, i] >= 0)
                cell = np.where(crossed, np.minimum(cell, before[:, j - 1] + price), cell)
            new[:, j + 1] = cell
        live = (i < na)[:, None]
        before, row = np.where(live, row, before), np.where(live, new, row)
    return row[np.arange(n), nb]


def pair_costs(u: pa.Array, v: pa.Array, spec: MatchSpec) -> np.ndarray:
    """Transformation cost of each pair of tuples."""
    n = len(u)
    pu, cu, tu, wu = _lists(u)
    pv, cv, tv, wv = _lists(v)
    coded = pa.concat_arrays([tu, tv]).dictionary_encode()
    words = np.array(coded.dictionary.to_pylist(), dtype=object)
    codes = coded.indices.to_numpy().astype(np.int64)
    wordu, wordv = codes[: len(tu)], codes[len(tu) :]
    total = np.zeros(n)
    for col in range(1, len(spec.columns) + 1):
        own_u, own_v = cu == col, cv == col
        size = np.maximum(np.bincount(pu[own_u], minlength=n), np.bincount(pv[own_v], minlength=n))
        level = np.ceil(np.log2(np.maximum(size, 1))).astype(int)
        for k in np.unique(level):
            rows = np.flatnonzero(level == k)
            for s in range(0, len(rows), max(1, STEP >> (2 * int(k)))):
                part = rows[s : s + max(1, STEP >> (2 * int(k)))]
                number = np.full(n, -1)
                number[part] = np.arange(len(part))
                iu, iv = own_u & (number[pu] >= 0), own_v & (number[pv] >= 0)
                total[part] += column_costs(*_padded(number[pu[iu]], wordu[iu], wu[iu], len(part)), *_padded(number[pv[iv]], wordv[iv], wv[iv], len(part)), words, spec.c_ins, spec.transposition)
    return total


def with_costs(pairs: DataFrame, spec: MatchSpec) -> DataFrame:
    """pairs (u, v, w_u, ...) without u and v, with cost and similarity."""
    keep = [c for c in pairs.columns if c not in ("u", "v")]
    schema = T.StructType([*(pairs.schema[c] for c in keep), T.StructField("cost", T.DoubleType()), T.StructField("similarity", T.DoubleType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at = {name: i for i, name in enumerate(batch.schema.names)}
            cost = pair_costs(batch.column(at["u"]), batch.column(at["v"]), spec)
            w = batch.column(at["w_u"]).to_numpy()
            with np.errstate(divide="ignore", invalid="ignore"):
                similarity = np.where(w > 0, 1 - np.minimum(cost / w, 1), np.where(cost == 0, 1.0, 0.0))
            yield pa.RecordBatch.from_arrays([*(batch.column(at[c]) for c in keep), pa.array(cost), pa.array(similarity)], names=[*keep, "cost", "similarity"])

    return map_arrow(pairs, run, schema)
