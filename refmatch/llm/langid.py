"""Language of a text by prediction by partial matching over byte contexts.

For each language a tree of byte contexts of up to ORDER bytes is counted once
and then frozen. A byte costs -log2 of its share in the longest known context;
where that context has not seen it, the context's escape (distinct / (seen +
distinct)) is paid and the next shorter context is asked; below the empty
context every byte costs 8 bits. Because the statistics are frozen, the whole
descent is worked out beforehand as one table, context by byte by language,
and the exact code length of a text is a sum of look-ups.

The trees are learned from a sample of whole labelled texts, about
SAMPLE_PER_LANG of each language, picked by a hash of the id; contexts seen
fewer than LEAST_SEEN times in it are left to their shorter ones.

A null text, or one without a letter, is `und` with score 0; so is every text
where nothing could be learned. Equal code lengths go to the first language in
order. Null langs and null ids are not learned from; a null id is not held out.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from refmatch.shipping import map_arrow

from .shared import hash_share, map_rows, with_text
from .textcore import segment_sums, steps, text_bytes

ORDER = 3
SAMPLE_PER_LANG = 300
LEAST_SEEN = 12
#: The score treats the difference of code lengths as if it came from so many bytes at most.
EVIDENCE_BYTES = 32
UNKNOWN = "und"
_PAD = b" " * ORDER


def held_out(doc_id: str = "doc_id") -> Column:
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % 4 == 2, F.lit(False))


def _stream(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Bytes of the texts, each behind a pad; places of their own bytes; bounds of the texts among these."""
    data = np.frombuffer(b"".join(x for t in texts for x in (_PAD, t)), dtype=np.uint8)
    sizes = np.array([len(t) for t in texts], dtype=np.int64)
    bounds = np.concatenate([[0], np.cumsum(sizes)])
    places = np.arange(bounds[-1]) + np.repeat((np.arange(len(texts)) + 1) * ORDER, sizes)
    return data, places, bounds


def gram_counts(sample: DataFrame) -> DataFrame:
    """(lang, size, gram, n): counts of byte strings of 1 to ORDER + 1 bytes; gram holds them in one number."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in steps(batch):
                names, codes = np.unique(part.column(1).to_numpy(zero_copy_only=False).astype(str), return_inverse=True)
                data, places, bounds = _stream(text_bytes(part.column(0)))
                lang = np.repeat(codes, np.diff(bounds)).astype(np.uint64) << np.uint64(32)
                gram = np.zeros(len(places), dtype=np.uint64)
                for size in range(1, ORDER + 2):
                    gram |= data[places - (size - 1)].astype(np.uint64) << np.uint64(8 * (size - 1))
                    keys, n = np.unique(lang | gram, return_counts=True)
                    yield pa.RecordBatch.from_arrays([pa.array(names[(keys >> np.uint64(32)).astype(int)].tolist(), pa.string()), pa.array(np.full(len(keys), size, np.int32)), pa.array((keys & np.uint64(0xFFFFFFFF)).astype(np.int64)), pa.array(n.astype(np.int64))], names=["lang", "size", "gram", "n"])

    return map_arrow(sample.select("text", "lang"), run, "lang string, size int, gram long, n long").groupBy("lang", "size", "gram").agg(F.sum("n").alias("n"))


@dataclass
class Trees:
    """Frozen tables. cost[context * symbols + symbol] has the bits in each language."""

    langs: list[str]
    symbol: np.ndarray  # byte -> symbol, 0 for bytes never seen
    n_symbols: int
    pair: np.ndarray  # two symbols -> row of triple, 0 if none
    best2: np.ndarray  # two symbols -> longest context that ends there
    triple: np.ndarray  # (row, symbol) -> context, or -1
    cost: np.ndarray

    def bits(self, texts: list[bytes]) -> np.ndarray:
        """Code length of each text in each language."""
        data, places, bounds = _stream(texts)
        s, k = self.symbol[data], self.n_symbols
        a, b, c, x = (s[places - i] for i in (3, 2, 1, 0))
        node = self.triple[self.pair[a * k + b] * k + c]
        short = node < 0
        node[short] = self.best2[(b * k + c)[short]]
        cost = self.cost[node * k + x]
        return np.stack([segment_sums(cost[:, j].astype(np.float64), bounds) for j in range(len(self.langs))], axis=1)


def build_trees(counts: list[tuple[str, int, int, int]], least: int = LEAST_SEEN) -> Trees | None:
    """Tables from counts (lang, size, gram, n); the last byte of a gram is its lowest."""
    langs = sorted({c[0] for c in counts})
    if not langs:
        return None
    by: list[list[dict[int, int]]] = [[{} for _ in langs] for _ in range(ORDER + 2)]
    at = {lang: i for i, lang in enumerate(langs)}
    for lang, size, gram, n in counts:
        by[size][at[lang]][gram] = n
    seen = sorted({g for d in by[1] for g in d})
    symbol = np.zeros(256, dtype=np.int32)
    symbol[seen] = np.arange(1, len(seen) + 1)
    k = len(seen) + 1
    # Contexts: (length, bytes) -> number; shorter ones first, so that a table row can build on its suffix's.
    number: dict[tuple[int, int], int] = {(0, 0): 0}
    for length in range(1, ORDER + 1):
        total: dict[int, int] = {}
        for d in by[length]:
            for g, n in d.items():
                total[g] = total.get(g, 0) + n
        for g in sorted(g for g, n in total.items() if n >= least and (length == 1 or (length - 1, g & ((1 << 8 * (length - 1)) - 1)) in number)):
            number[length, g] = len(number)
    cost = np.zeros((len(number), k, len(langs)), dtype=np.float32)
    sums, kinds = np.zeros((2, len(number), len(langs)))
    counted: list[list[tuple[int, int, int, int]]] = [[] for _ in range(ORDER + 1)]
    for length in range(ORDER + 1):
        for j in range(len(langs)):
            for g, n in by[length + 1][j].items():
                ctx = number.get((length, g >> 8))
                if ctx is not None:
                    counted[length].append((ctx, int(symbol[g & 255]), j, n))
                    sums[ctx, j] += n
                    kinds[ctx, j] += 1
    # A context's row is its suffix's finished row plus the escape, then the symbols that it has seen itself.
    escapes = np.where(sums > 0, np.log2(np.maximum(sums + kinds, 1)) - np.log2(np.maximum(kinds, 1)), 0.0)
    for length in range(ORDER + 1):
        for (own, g), ctx in number.items():
            if own == length:
                below = cost[number[length - 1, g & ((1 << 8 * (length - 1)) - 1)]] if length else 8.0
                cost[ctx] = below + escapes[ctx]
        if counted[length]:
            ctx, sym, j, n = np.array(counted[length]).T
            cost[ctx, sym, j] = np.log2(sums[ctx, j] + kinds[ctx, j]) - np.log2(n)
    pair, best2 = np.zeros(k * k, dtype=np.int32), np.zeros(k * k, dtype=np.int32)
    for (length, g), ctx in number.items():
        if length == 1:
            best2.reshape(k, k)[:, symbol[g]] = ctx
    for (length, g), ctx in number.items():
        if length == 2:
            best2[symbol[g >> 8] * k + symbol[g & 255]] = ctx
    triples = [(g, ctx) for (length, g), ctx in number.items() if length == 3]
    heads = {h: i + 1 for i, h in enumerate(sorted({g >> 8 for g, _ in triples}))}
    triple = np.full((len(heads) + 1) * k, -1, dtype=np.int32)
    for h, row in heads.items():
        pair[symbol[h >> 8] * k + symbol[h & 255]] = row
    for g, ctx in triples:
        triple[heads[g >> 8] * k + symbol[g & 255]] = ctx
    return Trees(langs, symbol, k, pair, best2, triple, cost.reshape(len(number) * k, len(langs)))


def train(docs: DataFrame, per_lang: int = SAMPLE_PER_LANG) -> Trees | None:
    """Trees from a sample of the rows that are not held out. Languages are few, so their counts may come to the driver."""
    known = docs.filter(F.col("lang").isNotNull() & F.col("text").isNotNull() & F.col("doc_id").isNotNull() & ~held_out()).select("doc_id", "lang", "text")
    sizes = {r["lang"]: r["n"] for r in known.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).collect()}
    if not sizes:
        return None
    share = F.lit(0.0)
    for lang, n in sizes.items():
        share = F.when(F.col("lang") == lang, F.lit(min(1.0, per_lang / n))).otherwise(share)
    picked = known.filter(hash_share(F.col("doc_id")) < share)
    return build_trees([tuple(r) for r in gram_counts(picked).collect()])


def predict(docs: DataFrame, trees: Trees | None, keep: list[str], pred: str = "lang_pred", score: str = "score") -> DataFrame:
    """Columns keep of docs with the predicted language and a score from 0 to 1."""
    if trees is None:
        return docs.select(*keep, F.lit(UNKNOWN).alias(pred), F.lit(0.0).alias(score))
    shared = docs.sparkSession.sparkContext.broadcast(trees)
    named, text = with_text(docs, keep, F.coalesce(F.col("text").rlike("\\p{L}"), F.lit(False)).alias("__letter"))

    def make() -> Callable:
        model = shared.value

        def step(batch: pa.RecordBatch) -> Iterator[tuple[pa.RecordBatch, list]]:
            for part in steps(batch, text):
                texts = text_bytes(part.column(part.schema.get_field_index(text)))
                ok = part.column(part.schema.get_field_index("__letter")).to_numpy(zero_copy_only=False)
                bits = model.bits(texts)
                first = bits.argmin(axis=1)
                size = np.maximum(1, np.array([len(t) for t in texts]))
                more = (bits - bits.min(axis=1, keepdims=True)) * np.minimum(1, EVIDENCE_BYTES / size)[:, None]
                sure = 1 / np.exp2(-more).sum(axis=1)
                yield part, [np.where(ok, np.array(model.langs, dtype=object)[first], UNKNOWN), np.where(ok, sure, 0.0)]

        return step

    return map_rows(named, keep, [(pred, T.StringType(), pa.string()), (score, T.DoubleType(), pa.float64())], make)


def digest(docs: DataFrame) -> DataFrame:
    docs = docs.select("doc_id", "text", "lang")
    out = predict(docs, train(docs), ["doc_id"])
    return out.select("doc_id", held_out().alias("held_out"), "lang_pred", "score")
