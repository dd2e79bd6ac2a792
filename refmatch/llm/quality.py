"""Quality of a text: gradient-boosted trees over histograms of document statistics.

The statistics of a text come from its bytes, words and lines alone. Trees of
one depth are grown level by level: each feature is cut into bins at quantiles
of the sample, gradients and curvatures are summed by node, feature and bin, and
the cut of the largest gain is taken. They are flattened into three arrays
(feature, cut, leaf), through which all rows and trees go down together.

Labels are learned from about SAMPLE_ROWS labelled rows, picked by a hash of the
id, none of them held out. A document with several labels counts as good if one
of them says so; null labels and ids are not learned from. Null texts have the
statistics of empty ones. Where nothing can be learned, every score is 0.5.
"""

from __future__ import annotations

import zlib
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .shared import hash_share, map_rows
from .textcore import U64, mix64, split_words, steps, text_bytes

SAMPLE_ROWS = 8_000
TREES, DEPTH, BINS, RATE, RIDGE = 60, 4, 48, 0.15, 1.0
THRESHOLD = 0.3

#: Groups of bytes whose shares are features; what is left is one more.
GROUPS = [b"abcdefghijklmnopqrstuvwxyz", b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"0123456789", b" \t", b"\n", b".", b",", b"!", b"?", b"#", b"$", b"%", b"&", b"*", b"|", b"=", b"@", b"/\\", b"<>", b"()[]{}", b"'\"`", b":;", b"-_~+^"]
_GROUP = np.full(256, len(GROUPS), dtype=np.int64)
for _i, _g in enumerate(GROUPS):
    _GROUP[list(_g)] = _i
_GROUP[128:] = len(GROUPS) + 1
N_GROUPS = len(GROUPS) + 2


def held_out(doc_id: str = "doc_id") -> Column:
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % 5 == 0, F.lit(False))


def _repeated(values: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """Share of each segment's values that equal an earlier one."""
    out = np.zeros(len(bounds) - 1)
    for i, (a, b) in enumerate(zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True)):
        if b - a > 1:
            s = np.sort(values[a:b])
            out[i] = (s[1:] == s[:-1]).mean()
    return out


def features(texts: list[bytes]) -> np.ndarray:
    """One row of statistics for each text."""
    n = len(texts)
    sizes = np.array([len(t) for t in texts], dtype=np.int64)
    data = np.frombuffer(b"".join(texts), dtype=np.uint8)
    doc = np.repeat(np.arange(n), sizes)
    shares = np.bincount(doc * N_GROUPS + _GROUP[data], minlength=n * N_GROUPS).reshape(n, N_GROUPS) / np.maximum(sizes, 1)[:, None]
    w = split_words(texts)
    counts, owner = w.counts, w.doc_of()
    lens = (w.ends - w.starts).astype(np.float64)
    some = np.maximum(counts, 1)
    mean = np.bincount(owner, lens, n) / some
    spread = np.sqrt(np.maximum(np.bincount(owner, lens * lens, n) / some - mean * mean, 0))
    longest = np.zeros(n)
    np.maximum.at(longest, owner, lens)
    first, last = _GROUP[w.data[w.starts]], _GROUP[w.data[w.ends - 1]]
    one = np.bincount(owner, lens == 1, n) / some
    capital = np.bincount(owner, first == 1, n) / some
    shout = np.bincount(owner, (first == 1) & (_GROUP[w.data[np.minimum(w.starts + 1, w.ends - 1)]] == 1), n) / some
    closing = np.bincount(owner, (last == 5) | (last == 7) | (last == 8), n) / some
    odd = np.bincount(owner, (last > 8) & (last < N_GROUPS - 1), n) / some
    h = w.hashes()
    pairs = mix64(h[:-1] * U64(3) + h[1:]) if len(h) > 1 else h
    pair_bounds = np.minimum(w.bounds, len(pairs))
    lines = [[zlib.crc32(x) for x in t.split(b"\n") if x] for t in texts]
    n_lines = np.array([len(x) for x in lines])
    line_bounds = np.concatenate([[0], np.cumsum(n_lines)])
    line_values = np.array([v for x in lines for v in x], dtype=np.int64)
    scalars = [np.log1p(sizes), np.log1p(counts), mean, spread, longest, one, capital, shout, closing, odd, _repeated(h, w.bounds), _repeated(pairs, pair_bounds), _repeated(line_values, line_bounds), np.log1p(n_lines), counts / np.maximum(n_lines, 1)]
    return np.concatenate([shares, np.stack(scalars, axis=1)], axis=1).astype(np.float64)


@dataclass
class Forest:
    """Complete trees, flattened: node i has children 2i+1 and 2i+2; a row goes right where its value is above the cut."""

    base: float
    feature: np.ndarray  # trees x inner nodes
    cut: np.ndarray
    leaf: np.ndarray  # trees x leaves

    def score(self, x: np.ndarray) -> np.ndarray:
        trees = np.arange(len(self.feature))[None, :]
        rows = np.arange(len(x))[:, None]
        node = np.zeros((len(x), len(self.feature)), dtype=np.int64)
        for _ in range(DEPTH):
            node = 2 * node + 1 + (x[rows, self.feature[trees, node]] > self.cut[trees, node])
        return 1 / (1 + np.exp(-(self.base + self.leaf[trees, node - (2**DEPTH - 1)].sum(axis=1))))


def grow(x: np.ndarray, y: np.ndarray, trees: int = TREES) -> Forest:
    """Boosted trees for the log-odds of y."""
    n, n_features = x.shape
    cuts = [np.unique(np.quantile(x[:, f], np.linspace(0, 1, BINS + 1)[1:-1])) for f in range(n_features)]
    code = np.stack([np.searchsorted(c, x[:, f], side="left") for f, c in enumerate(cuts)], axis=1)
    share = min(max(y.mean(), 1e-3), 1 - 1e-3)
    base = float(np.log(share / (1 - share)))
    total = np.full(n, base)
    inner, leaves = 2**DEPTH - 1, 2**DEPTH
    feature, cut, leaf = np.zeros((trees, inner), dtype=np.int64), np.full((trees, inner), np.inf), np.zeros((trees, leaves))
    place = np.arange(n_features) * BINS
    for t in range(trees):
        p = 1 / (1 + np.exp(-total))
        g, h = y - p, p * (1 - p)
        node = np.zeros(n, dtype=np.int64)
        for level in range(DEPTH):
            first, width = 2**level - 1, 2**level
            key = ((node - first)[:, None] * (n_features * BINS) + place[None, :] + code).ravel()
            shape = (width, n_features, BINS)
            gs = np.bincount(key, np.repeat(g, n_features), width * n_features * BINS).reshape(shape).cumsum(axis=2)
            hs = np.bincount(key, np.repeat(h, n_features), width * n_features * BINS).reshape(shape).cumsum(axis=2)
            all_g, all_h = gs[:, :, -1:], hs[:, :, -1:]
            gain = gs**2 / (hs + RIDGE) + (all_g - gs) ** 2 / (all_h - hs + RIDGE) - all_g**2 / (all_h + RIDGE)
            gain[(hs < 1) | (all_h - hs < 1)] = 0
            best = gain.reshape(width, -1).argmax(axis=1)
            for k in range(width):
                f, b = divmod(int(best[k]), BINS)
                if gain[k, f, b] > 1e-9 and b < len(cuts[f]):
                    feature[t, first + k], cut[t, first + k] = f, cuts[f][b]
            node = 2 * node + 1 + (x[np.arange(n), feature[t, node]] > cut[t, node])
        own = node - inner
        leaf[t] = RATE * np.bincount(own, g, leaves) / (np.bincount(own, h, leaves) + RIDGE)
        total += leaf[t, own]
    return Forest(base, feature, cut, leaf)


def _with_features(docs: DataFrame, keep: list[str]) -> DataFrame:
    def make() -> Callable:
        def step(batch: pa.RecordBatch) -> Iterator[tuple[pa.RecordBatch, list]]:
            for part in steps(batch, "__text"):
                yield part, [[r.tobytes() for r in features(text_bytes(part.column(part.schema.get_field_index("__text"))))]]

        return step

    return map_rows(docs, keep, [("features", T.BinaryType(), pa.binary())], make)


def train(docs: DataFrame, labels: DataFrame, rows: int = SAMPLE_ROWS) -> Forest | None:
    """Trees from a sample of labelled rows that are not held out; its size is bounded by a share, worked out from the count."""
    known = labels.filter(F.col("quality").isNotNull() & F.col("doc_id").isNotNull() & ~held_out()).groupBy("doc_id").agg(F.max("quality").alias("quality"))
    n = known.count()
    if not n:
        return None
    share = min(1.0, rows / n)
    picked = known.filter(hash_share(F.col("doc_id")) < share).select(F.col("doc_id").alias("__id"), "quality")
    both = docs.select("doc_id", F.col("text").alias("__text")).join(F.broadcast(picked), F.col("doc_id") == F.col("__id")).select("doc_id", "quality", "__text")
    sample = sorted(tuple(r) for r in _with_features(both, ["doc_id", "quality"]).collect())
    if not sample:
        return None
    x = np.array([np.frombuffer(r[2]) for r in sample])
    return grow(x, np.array([r[1] for r in sample], dtype=np.float64))


def predict(docs: DataFrame, forest: Forest | None, keep: list[str]) -> DataFrame:
    """Columns keep of docs with score."""
    if forest is None:
        return docs.select(*keep, F.lit(0.5).alias("score"))
    shared = docs.sparkSession.sparkContext.broadcast(forest)

    def make() -> Callable:
        model = shared.value

        def step(batch: pa.RecordBatch) -> Iterator[tuple[pa.RecordBatch, list]]:
            for part in steps(batch, "__text"):
                yield part, [model.score(features(text_bytes(part.column(part.schema.get_field_index("__text")))))]

        return step

    return map_rows(docs.select(*keep, F.col("text").alias("__text")), keep, [("score", T.DoubleType(), pa.float64())], make)


def digest(docs: DataFrame, labels: DataFrame) -> DataFrame:
    out = predict(docs.select("doc_id", "text"), train(docs, labels), ["doc_id"])
    return out.select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
