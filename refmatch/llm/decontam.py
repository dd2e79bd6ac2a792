"""Benchmark decontamination with suffix arrays over the training texts.

A shard is a block of documents. Its suffix array holds, in order of their
first WINDOW words, the places at which a document could agree with a test
item: those followed by enough words that occur in the items at all (a suffix
that begins otherwise agrees with no item). Every suffix of every test item is
then looked up by binary search, all of them at once; the range of places
found gives the verbatim occurrences, and occurrences that follow one another
in document and item are joined to the longest matches.

The items travel in blocks of BLOCK_BYTES; with more than one block each row
first gets a number of its own in a written table, and its hits are united by
it, so rows stay apart however much their columns agree. Null texts and texts without words hit
nothing; equal items count each by its own id, rows of one item id as one item;
a null item id is written as the empty string.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .shared import map_rows, with_text, written
from .textcore import ALNUM, split_words, steps, text_bytes

WINDOW = 10
#: Text of the items that is sent to the executors at once.
BLOCK_BYTES = 8 << 20


class TestItems:
    """Windows of a block of items as rows of word numbers, padded by -1 where an item is shorter."""

    def __init__(self, ids: list, texts: list[bytes], window: int = WINDOW):
        w = split_words(texts, ALNUM, lower=True)
        self.window, self.ids = window, ["" if i is None else str(i) for i in ids]
        self.words, number = np.unique(w.hashes(), return_inverse=True)
        rows, owner, place = [], [], []
        for i, (a, n) in enumerate(zip(w.bounds[:-1].tolist(), w.counts.tolist(), strict=True)):
            own = number[a : a + n] + 1
            for j in range(max(n - window, 0) + 1 if n else 0):
                part = own[j : j + window]
                rows.append(np.pad(part, (0, window - len(part)), constant_values=-1))
                owner.append(i)
                place.append(j)
        rows = np.array(rows, dtype=np.int32).reshape(-1, window)
        self.rows, which = np.unique(rows, axis=0, return_inverse=True)
        self.sizes = (self.rows >= 0).sum(axis=1)
        order = np.argsort(which.ravel(), kind="stable")
        self.owners = np.array(owner, dtype=np.int64)[order]
        self.places = np.array(place, dtype=np.int64)[order]
        self.owner_bounds = np.searchsorted(which.ravel()[order], np.arange(len(self.rows) + 1))
        self.least = int(self.sizes.min()) if len(self.rows) else 0

    def occurrences(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Bounds of the texts' words; word places and numbers of the windows that begin there."""
        w = split_words(texts, ALNUM, lower=True)
        none = np.zeros(0, dtype=np.int64)
        if not len(self.rows) or not len(w.starts):
            return w.bounds, none, none
        h = w.hashes()
        at = np.minimum(np.searchsorted(self.words, h), len(self.words) - 1)
        ids = np.where(self.words[at] == h, at + 1, 0).astype(np.int32)
        # Words from each place to the next one that is in no item, or to the text's end.
        n = len(ids)
        mark = np.where(ids == 0, np.arange(n), n)
        ahead = np.minimum.accumulate(mark[::-1])[::-1]
        run = np.minimum(ahead, np.repeat(w.bounds[1:], w.counts)) - np.arange(n)
        suffix = np.flatnonzero(run >= self.least)
        if not len(suffix):
            return w.bounds, none, none
        cols = [np.where(run[suffix] > d, ids[np.minimum(suffix + d, n - 1)], 0) for d in range(self.window)]
        order = np.lexsort(cols[::-1])
        suffix, table = suffix[order], np.stack([c[order] for c in cols], axis=1)
        low, high = self._search(table, False), self._search(table, True)
        hits = np.maximum(high - low, 0)
        number = np.repeat(np.arange(len(self.rows)), hits)
        inside = np.arange(len(number)) - np.repeat(np.cumsum(hits) - hits, hits)
        return w.bounds, suffix[low[number] + inside], number

    def _search(self, table: np.ndarray, after: bool) -> np.ndarray:
        """Binary search of all windows in the sorted suffixes: first place not below, or first above."""
        low = np.zeros(len(self.rows), dtype=np.int64)
        high = np.full(len(self.rows), len(table), dtype=np.int64)
        while (open_ := np.flatnonzero(low < high)).size:
            mid = (low[open_] + high[open_]) >> 1
            want, have = self.rows[open_], table[mid]
            differs = (want != have) & (want >= 0)
            d = differs.argmax(axis=1)
            rows = np.arange(len(open_))
            some = differs[rows, d]
            less = np.where(some, have[rows, d] < want[rows, d], after)
            low[open_] = np.where(less, mid + 1, low[open_])
            high[open_] = np.where(less, high[open_], mid)
        return low


def _united(starts: np.ndarray, ends: np.ndarray) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for a, b in zip(starts.tolist(), ends.tolist(), strict=True):
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


SPANS = T.ArrayType(T.StructType([T.StructField("start", T.LongType()), T.StructField("end", T.LongType())]))
_SPANS = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))
MATCHES = T.ArrayType(T.StructType([T.StructField(n, t) for n, t in (("item_id", T.StringType()), ("start", T.LongType()), ("item_start", T.LongType()), ("n", T.LongType()))]))
_MATCHES = pa.list_(pa.struct([("item_id", pa.string()), ("start", pa.int64()), ("item_start", pa.int64()), ("n", pa.int64())]))


def _scan_block(docs: DataFrame, text: str, keep: list[str], block: TestItems, matches: bool) -> DataFrame:
    shared = docs.sparkSession.sparkContext.broadcast(block)

    def make() -> Callable:
        items = shared.value

        def step(batch: pa.RecordBatch) -> Iterator[tuple[pa.RecordBatch, list]]:
            for part in steps(batch, text):
                bounds, place, number = items.occurrences(text_bytes(part.column(part.schema.get_field_index(text))))
                n_words = np.diff(bounds)
                spans: list[list] = [[] for _ in n_words]
                found: list[list] = [[] for _ in n_words]
                longest: list[list] = [[] for _ in n_words]
                order = np.lexsort((-items.sizes[number], place))
                place, number = place[order], number[order]
                doc = np.searchsorted(bounds, place, side="right") - 1
                for d in np.unique(doc).tolist():
                    own = slice(*np.searchsorted(doc, [d, d + 1]))
                    p, k = place[own] - bounds[d], number[own]
                    spans[d] = [{"start": a, "end": b} for a, b in _united(p, p + items.sizes[k])]
                    windows = np.unique(k)
                    found[d] = sorted({items.ids[i] for x in windows for i in np.unique(items.owners[items.owner_bounds[x] : items.owner_bounds[x + 1]])})
                    if matches:
                        longest[d] = items_matches(items, p, k)
                yield part, [n_words, spans, found, *([longest] if matches else [])]

        return step

    added = [("n_words", T.LongType(), pa.int64()), ("hit_spans", SPANS, _SPANS), ("items", T.ArrayType(T.StringType()), pa.list_(pa.string()))]
    return map_rows(docs, keep, added + ([("matches", MATCHES, _MATCHES)] if matches else []), make)


def items_matches(items: TestItems, place: np.ndarray, number: np.ndarray) -> list[dict]:
    """Longest verbatim matches of one document: runs of windows on one diagonal of (document, item)."""
    runs: dict[tuple[int, int], list[list[int]]] = {}
    for p, k in zip(place.tolist(), number.tolist(), strict=True):
        size = int(items.sizes[k])
        for x in range(items.owner_bounds[k], items.owner_bounds[k + 1]):
            item, q = int(items.owners[x]), int(items.places[x])
            own = runs.setdefault((item, p - q), [])
            if own and p <= own[-1][1]:
                own[-1][1] = max(own[-1][1], p + size)
            else:
                own.append([p, p + size])
    return [{"item_id": items.ids[i], "start": a, "item_start": a - diagonal, "n": b - a} for (i, diagonal), own in sorted(runs.items()) for a, b in own]


def find(docs: DataFrame, benchmark: DataFrame, keep: list[str], matches: bool = False, window: int = WINDOW, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """Columns keep of each row of docs with n_words, hit_spans (united word ranges), items (ids, sorted as strings), and on wish matches."""
    named, text = with_text(docs, keep)
    blocks, ids, texts, size = [], [], [], 0
    for r in benchmark.select("item_id", "text").toLocalIterator():
        ids.append(r["item_id"])
        texts.append((r["text"] or "").encode())
        size += len(texts[-1])
        if size >= block_bytes:
            blocks.append(TestItems(ids, texts, window))
            ids, texts, size = [], [], 0
    if ids or not blocks:
        blocks.append(TestItems(ids, texts, window))
    if len(blocks) == 1:
        return _scan_block(named, text, keep, blocks[0], matches)
    # The number is written with the row: worked out again for each block, it could name another one.
    named = written(named.withColumn("__row", F.monotonically_increasing_id()), "numbered")
    both = reduce(DataFrame.unionByName, (_scan_block(named.select("__row", text), text, ["__row"], b, matches) for b in blocks)).groupBy("__row", "n_words")
    lists = {c: F.flatten(F.collect_list(c)).alias(c) for c in ("hit_spans", "items", *(["matches"] if matches else []))}
    out = both.agg(*lists.values())
    start = F.expr("named_struct('out', cast(array() as array<struct<start:bigint,end:bigint>>), 'at', cast(null as struct<start:bigint,end:bigint>))")

    def join(acc: Column, s: Column) -> Column:
        meets = acc["at"].isNotNull() & (s["start"] <= acc["at"]["end"])
        both_ = F.struct(acc["at"]["start"].alias("start"), F.greatest(acc["at"]["end"], s["end"]).alias("end"))
        return F.struct(F.when(meets | acc["at"].isNull(), acc["out"]).otherwise(F.concat(acc["out"], F.array(acc["at"]))).alias("out"), F.when(meets, both_).otherwise(s).alias("at"))

    merged = F.aggregate(F.array_sort("hit_spans"), start, join, lambda a: F.when(a["at"].isNull(), a["out"]).otherwise(F.concat(a["out"], F.array(a["at"]))))
    out = out.withColumns({"hit_spans": merged, "items": F.array_sort(F.array_distinct("items"))})
    return named.select(*keep, "__row").join(out, "__row").select(*keep, "n_words", *lists)


def hit_words() -> Column:
    return F.aggregate("hit_spans", F.lit(0).cast("long"), lambda acc, s: acc + s["end"] - s["start"])


def longest() -> Column:
    """The longest of matches, as a struct of n (negative), start and item_id: the first by place, then by item; null without any."""
    return F.array_min(F.transform("matches", lambda m: F.struct((-m["n"]).alias("n"), m["start"].alias("start"), m["item_id"].alias("item_id"))))


def digest(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The counts and ids, with the words, first word place and item of the longest verbatim match."""
    out = find(docs.select("doc_id", "text"), benchmark, ["doc_id"], matches=True).withColumn("n_hit", hit_words()).withColumn("__most", longest())
    counts = [F.size("items").cast("long").alias("n_items"), F.sha2(F.concat_ws(",", "items"), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated")]
    most = [F.coalesce(-F.col("__most.n"), F.lit(0).cast("long")).alias("longest_match"), F.col("__most.start").alias("longest_start"), F.col("__most.item_id").alias("longest_item")]
    return out.select("doc_id", "n_words", "n_hit", *counts, *most)


def clean(docs: DataFrame, benchmark: DataFrame, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """docs without the rows that hold a window of an item; all columns stay."""
    # Other names than those that find() adds.
    names = {c: c if c == "text" else f"__c{i}" for i, c in enumerate(docs.columns)}
    plain = docs.select(*(F.col(c).alias(own) for c, own in names.items()), *([] if "text" in names else [F.col("text")]))
    out = find(plain, benchmark, list(names.values()), block_bytes=block_bytes)
    return out.filter(F.size("hit_spans") == 0).select(*(F.col(own).alias(c) for c, own in names.items()))
