r"""Exact BM25 top-k search: inverted index with block-max pruning, by shard, merged under global statistics.

Texts are split into words once: a table in the shared folder holds the distinct
terms of each document and how often each occurs. The queries of a block
(QUERY_BLOCK, QUERY_TERMS) are sent to every shard. A first pass over that table
counts the documents, their length and the documents of each term that is asked
for, over all shards. A sample of the documents is searched for the k-th best score of
each query, below which no shard need look. In the last, a shard takes its documents in pieces and
sorts those of a piece into blocks of like words (clusters by frequent terms, then
by length). A block has its postings by term and the largest weight of each term.

A block can add no more to a query than the sum of the largest weights of the
query's terms. Each query first reads the block of its best bound; every other
block is read for the queries alone whose k-th best score so far it may still
reach. Terms that a good part of a block has are summed as a matrix product for
many queries at once, the postings of all others are added one by one. Each shard
ends with k rows a query, from which the best k are taken.

Words are `[^\x00-\x2F\x3A-\x60\x7B-\x7F]+` of the lower-cased text. A query
is the set of distinct words of its text. Scores are rounded to 6 places before
they are ordered; ties go to the smaller doc_id, null ids last. Documents without
a common word are no hits; null texts have no words. Rows that repeat a doc_id
are hits of their own. Of documents of a piece with the same words, the k of the
smallest doc_id stand for all: the others share their score and come after them.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from refmatch.shipping import map_arrow

from .shared import input_bytes, written
from .textcore import ALNUM, U64, mix64, split_words, steps, text_bytes

K1, B = 1.2, 0.75
K = 10
#: Documents and postings of one piece of a shard, and documents of one block.
PIECE_DOCS, PIECE_POSTINGS, BLOCK = 8192, 3_000_000, 4096
#: Clusters of a piece are told apart by so many of its most frequent terms, in so many rounds.
CLUSTERS, FEATURES, ROUNDS = 8, 512, 4
#: Terms that this share of a block's documents has count as frequent.
FREQUENT = 1 / 16
#: Queries, and terms of them, that pass over the documents at once.
QUERY_BLOCK, QUERY_TERMS = 32768, 12_000_000
#: One document in so many is searched first, for a floor of each query's k-th score.
SAMPLE = 16
#: Bytes of input that a shard is meant for: there are as many as the corpus asks for.
SHARD_BYTES = 128 << 20
#: Terms of a block's longest lists are left out at first, for as much of a query's k-th score as this.
LEFT_OUT = 0.7
#: Scores, postings to add to them, and queries to confirm that are worked on at once.
_CELLS, _TOUCHES, _ROWS_AT_ONCE = 1 << 20, 1 << 20, 32
_KINDS = 16
#: Queries that a piece takes up at once, and whose hits a shard gives at once.
_ASKED = 2048


class Queries:
    """A block of queries: their distinct terms, and for each query the numbers of its terms."""

    def __init__(self, ids: list[int], terms: list[np.ndarray]):
        self.ids = np.array(ids, dtype=np.int64)
        self.bounds = np.concatenate([[0], np.cumsum([len(t) for t in terms])]).astype(np.int64)
        self.terms, number = np.unique(np.concatenate([*terms, np.zeros(0, dtype=U64)]), return_inverse=True)
        self.number = number.astype(np.int32)


def _term_sets(batch: pa.RecordBatch) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]:
    """Word fingerprints and bounds for slices of (id, text)."""
    for part in steps(batch):
        w = split_words(text_bytes(part.column(part.schema.get_field_index("text"))), ALNUM, lower=True)
        yield part, w.hashes(), w.bounds


def _sums(values: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """Sum of each segment, added up within it alone; 0 for an empty one."""
    out = np.zeros(len(bounds) - 1)
    some = np.flatnonzero(bounds[1:] > bounds[:-1])
    if len(some):
        out[some] = np.add.reduceat(values, bounds[some])
    return out


def _numbers(words: np.ndarray, terms: np.ndarray) -> np.ndarray:
    """Number of each word among the sorted terms, -1 if it is none."""
    if not len(terms):
        return np.full(len(words), -1)
    at = np.minimum(np.searchsorted(terms, words), len(terms) - 1)
    return np.where(terms[at] == words, at, -1)


_INDEX = "doc_id long, length long, terms binary, counts binary"


def index(docs: DataFrame) -> DataFrame:
    """Length, sorted distinct terms (8 bytes each) and their occurrences (4 bytes each) of every row (doc_id, text)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part, words, bounds in _term_sets(batch):
                # One sort of the fingerprints' numbers in all texts of the step.
                distinct, number = np.unique(words, return_inverse=True)
                keys, n = np.unique(np.repeat(np.arange(part.num_rows), np.diff(bounds)) * len(distinct) + number, return_counts=True)
                terms, n = distinct[keys % max(len(distinct), 1)], n.astype(np.int32)
                cut = np.searchsorted(keys, np.arange(part.num_rows + 1) * len(distinct))
                spans = list(zip(cut[:-1].tolist(), cut[1:].tolist(), strict=True))
                columns = [part.column(0), pa.array(np.diff(bounds), pa.int64()), pa.array([terms[x:y].tobytes() for x, y in spans], pa.binary()), pa.array([n[x:y].tobytes() for x, y in spans], pa.binary())]
                yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "length", "terms", "counts"])

    return map_arrow(docs.select("doc_id", "text"), run, _INDEX)


#: Rows of the index that are taken apart at once.
_ROWS = 1024


def _postings(batches: Iterator[pa.RecordBatch], terms: np.ndarray) -> Iterator[tuple[np.ndarray, ...]]:
    """(ids, lengths, document, term, occurrences) of rows of the index, for the terms that are asked for."""
    for batch in batches:
        for at in range(0, batch.num_rows, _ROWS):
            part = batch.slice(at, _ROWS)
            own = part.column(2).to_pylist()
            number = _numbers(np.frombuffer(b"".join(own), dtype=U64), terms)
            asked = np.flatnonzero(number >= 0)
            doc = np.repeat(np.arange(part.num_rows, dtype=np.int32), [len(x) // 8 for x in own])[asked]
            tf = np.frombuffer(b"".join(part.column(3).to_pylist()), dtype=np.int32)[asked]
            ids = part.column(0).fill_null(_NO_ID).to_numpy(zero_copy_only=False)
            yield ids, part.column(1).to_numpy(zero_copy_only=False), doc, number[asked].astype(np.int32), tf


def query_terms(queries: DataFrame) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part, words, bounds in _term_sets(batch):
                sets = [np.unique(words[a:b]).tobytes() for a, b in zip(bounds[:-1], bounds[1:], strict=True)]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(sets, pa.binary())], names=["query_id", "terms"])

    return map_arrow(queries, run, "query_id long, terms binary")


_CHUNK = 1 << 14


def statistics(indexed: DataFrame, block: Queries) -> tuple[int, int, np.ndarray]:
    """Documents, words, and documents of each of the block's terms, over all shards."""
    shared = indexed.sparkSession.sparkContext.broadcast(block.terms)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        terms = shared.value
        seen, n_docs, n_words = np.zeros(len(terms), dtype=np.int64), 0, 0
        for ids, lens, _, term, _ in _postings(batches, terms):
            n_docs += len(ids)
            n_words += int(lens.sum())
            # bincount of all terms would pass over the whole block's for each slice.
            which, n = np.unique(term, return_counts=True)
            seen[which] += n
        values = np.concatenate([[n_docs, n_words], seen])
        chunks = range(0, len(values), _CHUNK)
        yield pa.RecordBatch.from_arrays([pa.array(list(chunks), pa.int32()), pa.array([values[c : c + _CHUNK] for c in chunks], pa.list_(pa.int64()))], names=["chunk", "counts"])

    def add(table: pa.Table) -> pa.Table:
        total = np.sum([x.values.to_numpy() for x in table.column("counts")], axis=0)
        return pa.table({"chunk": pa.array([table.column("chunk")[0].as_py()], pa.int32()), "counts": pa.array([total], pa.list_(pa.int64()))})

    parts = map_arrow(indexed, run, "chunk int, counts array<long>").groupBy("chunk").applyInArrow(add, "chunk int, counts array<long>").collect()
    values = np.concatenate([np.zeros(0, dtype=np.int64), *(np.array(r["counts"]) for r in sorted(parts))])
    return (int(values[0]), int(values[1]), values[2:]) if len(values) else (0, 0, np.zeros(len(block.terms), dtype=np.int64))


def ragged(starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    n = ends - starts
    return np.arange(n.sum()) + np.repeat(starts - (np.cumsum(n) - n), n)


def _copies(ids: np.ndarray, lens: np.ndarray, doc: np.ndarray, term: np.ndarray, tf: np.ndarray, k: int) -> np.ndarray:
    """Whether a document is among the k of smallest id of those with its length and its occurrences of all terms."""
    own = mix64(mix64(term.astype(U64) << U64(32) | tf.astype(U64)))
    bounds = np.searchsorted(doc, np.arange(len(ids) + 1))
    marks = [np.zeros(len(ids), dtype=U64), np.zeros(len(ids), dtype=U64)]
    some = np.flatnonzero(np.diff(bounds))
    if len(some):
        marks[0][some] = np.add.reduceat(own, bounds[some])
        marks[1][some] = np.add.reduceat(mix64(own ^ U64(0x9E3779B97F4A7C15)), bounds[some])
    order = np.lexsort((ids, *marks, lens))
    same = np.ones(len(ids), dtype=bool)
    for x in (*marks, lens):
        same[1:] &= x[order][1:] == x[order][:-1]
    same[:1] = False
    heads = np.flatnonzero(~same)
    out = np.zeros(len(ids), dtype=bool)
    out[order] = np.arange(len(ids)) - np.repeat(heads, np.diff(np.append(heads, len(ids)))) < k
    return out & (np.diff(bounds) > 0)


def _clusters(n_docs: int, doc: np.ndarray, term: np.ndarray, n_terms: int) -> np.ndarray:
    """A cluster of each document by its most frequent terms; it only decides who shares a block, not what is found."""
    n = min(CLUSTERS, n_docs // 512)
    if n < 2:
        return np.zeros(n_docs, dtype=np.int64)
    df = np.bincount(term, minlength=n_terms)
    often = np.argsort(-df, kind="stable")[:FEATURES]
    column = np.full(n_terms, -1)
    column[often] = np.arange(len(often))
    used = np.flatnonzero(column[term] >= 0)
    x = np.zeros((n_docs, len(often)), dtype=np.float32)
    x[doc[used], column[term[used]]] = np.log(n_docs / df[often] + 0.5)[column[term[used]]]
    x /= np.maximum(np.sqrt((x * x).sum(axis=1, keepdims=True)), 1e-9)
    # The first centres are documents unlike all centres before them.
    sample = x[:: max(1, n_docs // 1024)]
    near, centres = np.zeros(len(sample), dtype=np.float32), []
    for _ in range(n):
        # A few documents like the one that is least like the others, so that no stray one is a centre.
        like = sample @ sample[int(np.argmin(near))]
        centre = sample[np.argsort(-like)[:16]].mean(axis=0)
        centres.append(centre / max(float(np.sqrt(centre @ centre)), 1e-9))
        near = np.maximum(near, sample @ centres[-1])
    middle = np.array(centres)
    own = np.argmax(x @ middle.T, axis=1)
    for _ in range(ROUNDS):
        sums = np.array([x[own == i].sum(axis=0) for i in range(n)])
        middle = sums / np.maximum(np.sqrt((sums * sums).sum(axis=1, keepdims=True)), 1e-9)
        own = np.argmax(x @ middle.T, axis=1)
    return own


class Block:
    """Postings of a block of documents; most has the largest weight of each term.

    Lists by term are in single precision: they say which documents may be hits.
    Postings by document, in full precision, say what those score.
    """

    def __init__(self, ids: np.ndarray, bounds: np.ndarray, term: np.ndarray, weight: np.ndarray, n_terms: int):
        self.ids, self.own_bounds, self.own_term, self.own_weight, n = ids, bounds, term, weight, len(ids)
        order = np.argsort(term, kind="stable")
        doc, term, weight = np.repeat(np.arange(n, dtype=np.int32), np.diff(bounds))[order], term[order], weight[order]
        df = np.bincount(term, minlength=n_terms)
        heads = np.cumsum(df) - df
        self.most = np.zeros(n_terms)
        some = np.flatnonzero(df)
        self.most[some] = np.maximum.reduceat(weight, heads[some])
        #: Lists by length: class c has those of 2^(c - 1) documents and more; frequent terms have the last.
        frequent = df >= max(8, FREQUENT * n)
        self.kind = np.where(frequent, _KINDS - 1, np.minimum(np.frexp(df)[1], _KINDS - 2)).astype(np.int8)
        self.column = np.where(frequent, np.cumsum(frequent) - 1, -1).astype(np.int32)
        self.dense = np.zeros((int(frequent.sum()), n), dtype=np.float32)
        often = frequent[term]
        self.dense[self.column[term[often]], doc[often]] = weight[often]
        self.doc, self.weight = doc[~often], weight[~often].astype(np.float32)
        self.bounds = np.concatenate([[0], np.cumsum(np.where(frequent, 0, df))])


class Best:
    """The k best (score, id) of each query so far, best first; least is the k-th score, or a floor that k documents elsewhere reach."""

    def __init__(self, n: int, k: int, floor: np.ndarray | None = None):
        self.k, self.score, self.ids, self.least = k, np.full((n, k), -np.inf), np.full((n, k), _NO_ID), np.zeros(n) if floor is None else floor.copy()

    def part(self, a: int, b: int) -> Best:
        """Queries a to b; what is added to the part is added here."""
        own = Best(0, self.k)
        own.score, own.ids, own.least = self.score[a:b], self.ids[a:b], self.least[a:b]
        return own

    def add(self, q: np.ndarray, score: np.ndarray, ids: np.ndarray) -> None:
        """Hits of queries q (sorted)."""
        own = np.unique(q)
        q, score, ids = np.concatenate([np.repeat(own, self.k), q]), np.concatenate([self.score[own].ravel(), np.round(score, 6)]), np.concatenate([self.ids[own].ravel(), ids])
        order = np.lexsort((ids, -score, q))
        heads = np.searchsorted(q[order], own)
        first = order[(heads[:, None] + np.arange(self.k)[None, :])]
        self.score[own], self.ids[own] = score[first], ids[first]
        self.least[own] = np.maximum(self.score[own, -1], self.least[own])


def _add_lists(score: np.ndarray, block: Block, row: np.ndarray, terms: np.ndarray) -> None:
    """Adds the lists of terms that are not frequent to the rows of score."""
    starts, ends, flat = block.bounds[terms], block.bounds[terms + 1], score.ravel()
    some = np.flatnonzero(ends > starts)
    starts, ends, place = starts[some], ends[some], row[some] * score.shape[1]
    # So many lists at once that their postings stay few.
    total, at = np.cumsum(ends - starts), 0
    while at < len(some):
        to = max(at + 1, int(np.searchsorted(total, (total[at - 1] if at else 0) + _TOUCHES, side="right")))
        postings = ragged(starts[at:to], ends[at:to])
        np.add.at(flat, block.doc[postings] + np.repeat(place[at:to], ends[at:to] - starts[at:to]), block.weight[postings])
        at = to


def _confirm(block: Block, own: np.ndarray, i: np.ndarray, d: np.ndarray, number: np.ndarray, bounds: np.ndarray, best: Best) -> None:
    """Scores documents d for queries own[i] (sorted) in full precision and adds the hits."""
    n_terms = len(block.most)
    rows, first = np.unique(i, return_index=True)
    first = np.append(first, len(i))
    member = np.zeros((min(_ROWS_AT_ONCE, len(rows)), n_terms), dtype=bool)
    at = 0
    while at < len(rows):
        size = np.cumsum(block.own_bounds[d[first[at] : first[min(at + len(member), len(rows))]] + 1] - block.own_bounds[d[first[at] : first[min(at + len(member), len(rows))]]])
        to = max(at + 1, int(np.searchsorted(size[first[at + 1 : min(at + len(member), len(rows)) + 1] - first[at] - 1], _TOUCHES, side="right")) + at)
        q, pairs = own[rows[at:to]], slice(first[at], first[to])
        terms = number[ragged(bounds[q], bounds[q + 1])]
        line = np.repeat(np.arange(len(q)), bounds[q + 1] - bounds[q])
        member[line, terms] = True
        starts, ends = block.own_bounds[d[pairs]], block.own_bounds[d[pairs] + 1]
        postings = ragged(starts, ends)
        asked = member[np.repeat(np.searchsorted(rows[at:to], i[pairs]), ends - starts), block.own_term[postings]]
        score = np.add.reduceat(np.where(asked, block.own_weight[postings], 0.0), np.cumsum(ends - starts) - (ends - starts))
        member[line, terms] = False
        floor = np.maximum(0.0, best.least[own[i[pairs]]] - 1e-6)
        good = score > floor
        if good.any():
            best.add(own[i[pairs][good]], score[good], block.ids[d[pairs][good]])
        at = to


def search_block(block: Block, number: np.ndarray, bounds: np.ndarray, which: np.ndarray, best: Best) -> int:
    """Adds the block's hits of queries which to best; number[bounds[q]:bounds[q + 1]] are the terms of query q.

    Gives the number of queries whose frequent terms were left out.
    """
    n, at_once, left_out = len(block.ids), max(1, _CELLS // len(block.ids)), 0
    for first in range(0, len(which), at_once):
        own = which[first : first + at_once]
        sizes = bounds[own + 1] - bounds[own]
        terms = number[ragged(bounds[own], bounds[own + 1])]
        row = np.repeat(np.arange(len(own)), sizes)
        kind = block.kind[terms]
        # Terms of the longest lists are left out as long as they make up a good part of the k-th score at most.
        most = np.bincount(row * _KINDS + kind, block.most[terms], len(own) * _KINDS).reshape(-1, _KINDS)
        above = np.cumsum(most[:, ::-1], axis=1)[:, ::-1]
        least = np.maximum(0.0, best.least[own] - 1e-6)
        # A sum of m weights, none negative, is wrong by m rounding errors at most.
        share = 1 - (sizes + 4) * 2.0**-23
        from_kind = _KINDS - np.count_nonzero(above <= LEFT_OUT * least[:, None], axis=1)
        light = from_kind < _KINDS
        if light.any():
            some = np.flatnonzero(light)
            place = np.cumsum(light) - 1
            taken = np.flatnonzero(light[row] & (kind < from_kind[row]))
            score = np.zeros((len(some), n), dtype=np.float32)
            _add_lists(score, block, place[row[taken]], terms[taken])
            good = score > ((least[some] - above[some, from_kind[some]]) * share[some])[:, None]
            many = np.count_nonzero(good, axis=1) > max(4, n // 64)
            good[many] = False
            light[some[many]] = False
            left_out += int(light.sum())
            i, d = np.nonzero(good)
            if len(i):
                _confirm(block, own, some[i], d, number, bounds, best)
        rest = np.flatnonzero(~light)
        if not len(rest):
            continue
        place, taken = np.cumsum(~light) - 1, np.flatnonzero(~light[row])
        row, terms = place[row[taken]], terms[taken]
        column = block.column[terms]
        asked = np.zeros((len(rest), len(block.dense)), dtype=np.float32)
        asked[row[column >= 0], column[column >= 0]] = 1
        score = asked @ block.dense
        _add_lists(score, block, row, terms)
        good = score > (np.maximum(0.0, best.least[own[rest]] - 1e-6) * share[rest])[:, None]
        many = np.flatnonzero(np.count_nonzero(good, axis=1) > best.k)
        if len(many) and n > best.k:
            kth = np.partition(score[many], n - best.k, axis=1)[:, n - best.k]
            good[many] &= score[many] >= (kth * (2 * share[rest[many]] - 1) - 1e-6)[:, None]
        i, d = np.nonzero(good)
        if len(i):
            _confirm(block, own, rest[i], d, number, bounds, best)
    return left_out


def search_piece(ids: np.ndarray, lens: np.ndarray, doc: np.ndarray, term: np.ndarray, tf: np.ndarray, idf: np.ndarray, mean: float, queries: Queries, best: Best) -> int:
    """Adds the hits of a piece (postings by document) to best; gives the number of pairs of query and block read."""
    kept = _copies(ids, lens, doc, term, tf, best.k)
    if not kept.any():
        return 0
    use = kept[doc]
    doc, term, tf = (np.cumsum(kept, dtype=np.int32) - 1)[doc[use]], term[use], tf[use]
    ids, lens = ids[kept], lens[kept]
    weight = idf[term] * tf * (K1 + 1) / (tf + K1 * (1 - B + B * lens[doc] / mean))
    # The piece's own numbers for its terms.
    here = np.zeros(len(queries.terms), dtype=bool)
    here[term] = True
    n_terms = int(here.sum())
    local = np.where(here, np.cumsum(here, dtype=np.int32) - 1, -1)
    term = local[term]

    cluster = _clusters(len(ids), doc, term, n_terms)
    order = np.lexsort((lens, cluster))
    sizes = np.bincount(cluster)
    starts = np.concatenate([np.linspace(a, a + s, -(-s // BLOCK) + 1).astype(np.int64)[:-1] for a, s in zip(np.cumsum(sizes) - sizes, sizes, strict=True) if s])
    # Postings in the new order of their documents.
    own = np.searchsorted(doc, np.arange(len(ids) + 1))
    taken = ragged(own[order], own[order + 1])
    ids, term, weight = ids[order], term[taken], weight[taken]
    own = np.concatenate([[0], np.cumsum(np.diff(own)[order])])
    blocks = []
    for a, e in zip(starts.tolist(), [*starts[1:].tolist(), len(ids)], strict=True):
        p = slice(own[a], own[e])
        blocks.append(Block(ids[a:e], own[a : e + 1] - own[a], term[p], weight[p], n_terms))

    read = 0
    for at in range(0, len(queries.ids), _ASKED):
        # Queries keep those of their terms that the piece has.
        cut = queries.bounds[at : at + _ASKED + 1]
        number = local[queries.number[cut[0] : cut[-1]]]
        bounds = np.concatenate([[0], np.cumsum(number >= 0)])[cut - cut[0]]
        number = number[number >= 0]
        own = best.part(at, at + _ASKED)
        most = np.array([_sums(b.most[number], bounds) for b in blocks])
        first = np.argmax(most, axis=0)
        for early in (True, False):
            for i, b in enumerate(blocks):
                which = np.flatnonzero((most[i] > np.maximum(0.0, own.least - 2e-6)) & ((first == i) == early))
                read += len(which)
                if len(which):
                    search_block(b, number, bounds, which, own)
    return read


_NO_ID = np.iinfo(np.int64).max


def search_all(indexed: DataFrame, block: Queries, k: int, shards: int) -> DataFrame:
    n_docs, n_words, seen = statistics(indexed, block)
    idf = np.log(1 + (n_docs - seen + 0.5) / (seen + 0.5))
    context = indexed.sparkSession.sparkContext
    shared = context.broadcast((block, idf, max(n_words / max(n_docs, 1), 1e-9)))
    # What the k-th best document of a sample scores is a floor for all shards.
    sample = indexed.filter(F.expr(f"pmod(xxhash64(doc_id, length), {SAMPLE}) = 0")).coalesce(context.defaultParallelism)
    best = Window.partitionBy("query_id").orderBy(F.col("score").desc())
    kth = _hits(sample, shared, None, k).withColumn("rank", F.row_number().over(best)).filter(F.col("rank") == k).select("query_id", "score").collect()
    by_id = {r["query_id"]: r["score"] for r in kth}
    floor = np.array([by_id.get(q, 0.0) for q in block.ids.tolist()])
    return _hits(indexed.coalesce(shards), shared, context.broadcast(floor), k)


def _hits(indexed: DataFrame, shared: Broadcast, floor: Broadcast | None, k: int) -> DataFrame:
    """The k best hits of each shard that reach the floor of their query."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        queries, weights, mean = shared.value
        best = Best(len(queries.ids), k, floor.value if floor else None)
        held: list[tuple] = []

        def flush() -> None:
            shift = np.cumsum([0, *(len(h[0]) for h in held)])
            piece = [np.concatenate([h[i] + int(shift[j]) if i == 2 else h[i] for j, h in enumerate(held)]) for i in range(5)]
            held.clear()
            search_piece(*piece, weights, mean, queries, best)

        docs_held = postings_held = 0
        for part in _postings(batches, queries.terms):
            held.append(part)
            docs_held, postings_held = docs_held + len(part[0]), postings_held + len(part[2])
            if docs_held >= PIECE_DOCS or postings_held >= PIECE_POSTINGS:
                flush()
                docs_held = postings_held = 0
        if held:
            flush()
        for at in range(0, len(queries.ids), _ASKED):
            score, ids = best.score[at : at + _ASKED], best.ids[at : at + _ASKED]
            q, place = np.nonzero(score > -np.inf)
            yield pa.RecordBatch.from_arrays([pa.array(queries.ids[at + q]), pa.array(ids[q, place], mask=ids[q, place] == _NO_ID), pa.array(score[q, place])], names=["query_id", "doc_id", "score"])

    return map_arrow(indexed, run, "query_id long, doc_id long, score double")


def search(docs: DataFrame, queries: DataFrame, k: int = K, shards: int | None = None, query_block: int = QUERY_BLOCK) -> DataFrame:
    """query_id, rank, doc_id, score: the k best rows of docs (doc_id, text) for each query (query_id, text)."""
    docs = docs.select("doc_id", "text")
    n = shards or max(2 * docs.sparkSession.sparkContext.defaultParallelism, math.ceil(input_bytes(docs) / SHARD_BYTES))
    indexed = written(index(docs), "search-index")
    parts, ids, terms, held = [], [], [], 0

    def close() -> None:
        parts.append(search_all(indexed, Queries(ids, terms), k, n))

    for r in query_terms(queries.select("query_id", "text")).toLocalIterator():
        ids.append(r["query_id"])
        terms.append(np.frombuffer(r["terms"], dtype=U64))
        held += len(terms[-1])
        if len(ids) == query_block or held >= QUERY_TERMS:
            close()
            ids, terms, held = [], [], 0
    if ids or not parts:
        close()
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    ranked = out.withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy(F.col("score").desc(), F.col("doc_id").asc_nulls_last())).cast("long"))
    return ranked.filter(F.col("rank") <= k).select("query_id", "rank", "doc_id", "score")


def digest(docs: DataFrame) -> DataFrame:
    """Every document whose id is divisible by 100 as a query against all documents."""
    queries = docs.filter("doc_id % 100 = 0").select(F.col("doc_id").alias("query_id"), "text")
    return search(docs, queries)
