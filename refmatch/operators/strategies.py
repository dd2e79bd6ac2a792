"""Accuracy of several signature strategies under several error profiles, all in one pass over the reference.

Signatures of fewer coordinates are the first coordinates of longer ones, and
weights do not depend on them. So one index, of the longest signature with the
token, has the lists of all strategies: a tuple is a candidate of a strategy if
it shares a key of one of the strategy's coordinates with the input.

An input counts if no candidate comes before its seed. The seed's similarity is
therefore a floor that is known beforehand: a candidate is compared exactly only
if a cost that no transformation goes below leaves room for it. Nothing rests on
scores here, so the answers are those of comparing every candidate.

The inputs, a stated query set, go to the shards of the reference, and each shard
reads its own lists.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from refmatch.functions.kernel import _lists, _padded, pair_costs
from refmatch.functions.text import signature, token_table
from refmatch.shipping import map_arrow
from refmatch.spec import MatchSpec
from refmatch.storage import spread, written

from .weights import TokenWeights, token_frequencies, weighted

#: Tuples of a shard, inputs whose bounds are worked out together, pairs compared together.
SHARD, BLOCK, PAIRS = 8192, 48, 1 << 15
#: Classes of letters, and how many of each are told apart, in the floor of edit distances.
LETTERS, LEVELS = 37, 2
#: Candidates of an input that are compared before it is seen whether one of them has beaten the seed already.
ROUNDS = (0, 4, 64, 1024, 1 << 62)


def letters(words: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """For each word: which classes occur once, twice, ... (LEVELS of them), then its length; and the letters beyond these levels."""
    size = np.array([len(w) for w in words], dtype=np.int64)
    codes = np.frombuffer("".join(words).encode("utf-32-le", "surrogatepass"), dtype=np.uint32).astype(np.int64)
    counts = np.bincount(np.repeat(np.arange(len(words)), size) * LETTERS + codes % LETTERS, minlength=len(words) * LETTERS).reshape(-1, LETTERS)
    return np.concatenate([*(counts >= k for k in range(1, LEVELS + 1)), size[:, None]], axis=1).astype(np.float32), np.maximum(counts - LEVELS, 0).sum(axis=1).astype(np.float32)


def distance_floor(left: tuple[np.ndarray, np.ndarray], right: tuple[np.ndarray, np.ndarray]) -> np.ndarray:
    """What the edit distance by the longer length is at least, of each word on the left (rows) and on the right: letters without a partner must be changed."""
    (a, over), (b, _) = left, right
    longest = np.maximum(np.maximum(a[:, -1:], b[:, -1]), 1)
    shared = a[:, :-1] @ b[:, :-1].T + over[:, None]
    return np.clip(1 - shared / longest, 0, 1)


def insertion_floor(weights: np.ndarray, size: np.ndarray, most: int, c_ins: float) -> np.ndarray:
    """For inputs of 0 to most tokens in a column (columns): the tuple's tokens beyond as many are inserted, at least the lightest."""
    light = np.sort(np.where(np.arange(weights.shape[1]) < size[:, None], weights, np.inf), axis=1)
    sums = np.concatenate([np.zeros((len(size), 1)), np.cumsum(np.where(np.isfinite(light), light, 0), axis=1)], axis=1)
    beyond = np.maximum(size[:, None] - np.arange(most + 1), 0)
    return (c_ins * np.take_along_axis(sums, beyond, axis=1)).astype(np.float32)


class Queries:
    """The inputs in the form that shards read.

    inputs: no, seed_tid, w_u and tokens (col, pos, token, w, sig) sorted by seed; seeds: for each input the tokens of its seed.
    stops: keys (coord, col, gram) above the stop threshold. strategies: bits of their coordinates.
    """

    def __init__(self, inputs: pa.Table, seeds: pa.Array, stops: set, strategies: list[int], spec: MatchSpec):
        self.spec, self.u = spec, inputs["tokens"].combine_chunks()
        self.no, self.seed, w_u = (inputs[c].to_numpy() for c in ("no", "seed_tid", "w_u"))
        own, other = self.u.to_pylist(), seeds.to_pylist()
        self.of_mask = np.array([sum((s & m > 0) << i for i, s in enumerate(strategies)) for m in range(1 << (spec.h + 1))], dtype=np.int64)
        similarity = 1 - np.minimum(pair_costs(self.u, seeds, spec) / w_u, 1)
        self.w_u, self.floor = w_u, np.round(similarity, 9)
        # Costs are worked out in single precision: the slack is far above its error.
        self.limit = np.where(self.floor > 0, w_u * (1 - similarity) + 1e-4 * w_u, np.inf)
        numbers: dict = {}
        keys, met = [], []
        for u, v in zip(own, other, strict=True):
            k = {key for t in u if t["w"] > 0 for key in _keys(t)} - stops
            keys.append(sorted((numbers.setdefault(x, len(numbers)), x[0]) for x in k))
            met.append(sum(1 << c for c in {x[0] for x in k & {key for t in v for key in _keys(t)}}))
        #: Strategies under which the seed is a candidate: under others nothing can be won.
        self.wanted = self.of_mask[met]
        self.key_rows = np.repeat(np.arange(len(keys)), [len(k) for k in keys])
        self.key_numbers, self.key_coords = (np.array([x[i] for k in keys for x in k], dtype=np.int64) for i in (0, 1))
        self.n_keys, self.grams = len(numbers), {}
        for (coord, col, gram), number in numbers.items():
            self.grams.setdefault((coord, col), ([], []))
            for part, x in zip(self.grams[coord, col], (gram, number), strict=True):
                part.append(x)
        self.blocks = [(at, min(at + BLOCK, len(own)), self._columns(own[at : at + BLOCK])) for at in range(0, len(own), BLOCK)]
        self.most = [max((int(columns[c][2].max()) for *_, columns in self.blocks), default=0) for c in range(len(spec.columns))]

    def _columns(self, own: list) -> list[tuple]:
        """For each column its distinct words (as letters), their weights in its distinct values, the number of words of a value, and each input's value."""
        columns = []
        for col in range(1, len(self.spec.columns) + 1):
            values = [tuple((t["token"], t["w"]) for t in u if t["col"] == col) for u in own]
            named = {v: i for i, v in enumerate(dict.fromkeys(values))}
            words = {w: i for i, w in enumerate(dict.fromkeys(t for v in named for t, _ in v))}
            weights = np.zeros((len(words), len(named)), dtype=np.float32)
            for v, i in named.items():
                for t, w in v:
                    weights[words[t], i] += w
            columns.append((letters(list(words)), weights, np.array([len(v) for v in named]), np.array([named[v] for v in values])))
        return columns


def _keys(t: dict) -> list[tuple[int, int, str]]:
    """Keys (coord, col, gram) of a token with its signature."""
    return [(0, t["col"], t["token"]), *((j, t["col"], g) for j, g in enumerate(t["sig"], start=1))]


class Shard:
    """Some tuples of the reference, with their lists of the keys that inputs look up."""

    def __init__(self, rows: pa.Table, q: Queries):
        self.q, self.tid, self.v = q, rows["id"].to_numpy(), rows["tokens"].combine_chunks()
        n, (pair, col, token, w) = len(self.tid), _lists(self.v)
        first, last = self.v.offsets[0].as_py(), self.v.offsets[-1].as_py()
        sig = self.v.values.slice(first, last - first).field("sig")
        self.columns = []
        for c in range(1, len(q.spec.columns) + 1):
            own = np.flatnonzero(col == c)
            coded = token.take(pa.array(own)).dictionary_encode()
            words, weights, size = _padded(pair[own], coded.indices.to_numpy(), w[own], n)
            self.columns.append((letters(coded.dictionary.to_pylist()), words, insertion_floor(weights, size, q.most[c - 1], q.spec.c_ins)))
        numbers, tuples = [], []
        offsets = sig.offsets.to_numpy()
        of = np.repeat(np.arange(len(sig)), np.diff(offsets))
        coord = np.arange(offsets[0], offsets[-1]) - offsets[of] + 1
        grams = sig.values.slice(int(offsets[0]), int(offsets[-1] - offsets[0]))
        for values, coords, at in ((token, np.zeros(len(token), dtype=np.int64), np.arange(len(token))), (grams, coord, of)):
            for (j, c), (names, known) in q.grams.items():
                rows_ = np.flatnonzero((coords == j) & (col[at] == c))
                found = pc.index_in(values.take(pa.array(rows_)), value_set=pa.array(names, values.type)).fill_null(-1).to_numpy()
                numbers.append(np.array(known, dtype=np.int64)[found[found >= 0]])
                tuples.append(pair[at[rows_[found >= 0]]])
        numbers, tuples = np.concatenate([np.zeros(0, dtype=np.int64), *numbers]), np.concatenate([np.zeros(0, dtype=np.int64), *tuples])
        order = np.argsort(numbers, kind="stable")
        self.tuples = tuples[order]
        self.starts = np.searchsorted(numbers[order], np.arange(q.n_keys + 1))

    def coords(self, a: int, b: int) -> np.ndarray:
        """For inputs a to b and each tuple, the coordinates in which they share a key, as bits."""
        q, n = self.q, len(self.tid)
        out = np.zeros((b - a) * n, dtype=np.uint8)
        own = slice(*np.searchsorted(q.key_rows, (a, b)))
        keys, rows = q.key_numbers[own], q.key_rows[own] - a
        for j in range(q.spec.h + 1):
            of = q.key_coords[own] == j
            start, size = self.starts[keys[of]], self.starts[keys[of] + 1] - self.starts[keys[of]]
            at = np.repeat(start - (np.cumsum(size) - size), size) + np.arange(size.sum())
            out[np.repeat(rows[of] * n, size) + self.tuples[at]] |= 1 << j
        return out.reshape(b - a, n)

    def cost_floor(self, columns: list[tuple]) -> np.ndarray:
        """For each input of a block and each tuple a cost that no transformation goes below: each token is replaced by its nearest, what is too many inserted."""
        total = np.zeros((len(columns[0][3]), len(self.tid)), dtype=np.float32)
        for (vocab, words, inserted), (own, weights, size, value) in zip(self.columns, columns, strict=True):
            far = np.concatenate([distance_floor(vocab, own), np.ones((1, len(own[0])), dtype=np.float32)])  # the last row stands for no token
            near = np.ones((len(self.tid), len(own[0])), dtype=np.float32)
            for p in range(words.shape[1]):
                np.minimum(near, far[words[:, p]], out=near)
            cost = weights.T @ near.T + inserted.T[size]
            total += cost[value]
        return total

    def beaten(self) -> np.ndarray:
        """For each input the strategies (bits) under which a candidate of this shard comes before its seed."""
        q = self.q
        out, inputs, tuples, masks, floors = np.zeros(len(q.no), dtype=np.int64), [], [], [], []
        for a, b, columns in q.blocks:
            own = q.of_mask[self.coords(a, b)]
            own &= q.wanted[a:b, None]
            # At similarity 0 every candidate of a smaller id comes before the seed.
            for i in np.flatnonzero(q.floor[a:b] == 0):
                out[a + i] |= np.bitwise_or.reduce(own[i, self.tid < q.seed[a + i]], initial=0)
            floor = self.cost_floor(columns)
            i, t = np.nonzero((own != 0) & (floor <= q.limit[a:b, None]) & (self.tid != q.seed[a:b, None]))
            for part, x in zip((inputs, tuples, masks, floors), (i + a, t, own[i, t], floor[i, t]), strict=True):
                part.append(x)
        i, t, own, floor = (np.concatenate(x) for x in (inputs, tuples, masks, floors))
        order = np.lexsort((floor, i))
        i, t, own = i[order], t[order], own[order]
        rank = np.arange(len(i)) - np.searchsorted(i, i)
        for low, high in zip(ROUNDS, ROUNDS[1:]):
            left = np.flatnonzero((rank >= low) & (rank < high) & (own & ~out[i] != 0))
            for s in range(0, len(left), PAIRS):
                at = left[s : s + PAIRS]
                similarity = np.round(1 - np.minimum(pair_costs(q.u.take(pa.array(i[at])), self.v.take(pa.array(t[at])), q.spec) / q.w_u[i[at]], 1), 9)
                first = (similarity > q.floor[i[at]]) | ((similarity == q.floor[i[at]]) & (self.tid[t[at]] < q.seed[i[at]]))
                np.bitwise_or.at(out, i[at][first], own[at][first])
        return out


def beaten(tuples: DataFrame, queries: Queries) -> DataFrame:
    """(no, strategies): inputs whose seed is beaten in a shard, and under which strategies."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept: list[pa.RecordBatch] = []
        for batch in batches:
            kept.append(batch)
            if sum(map(len, kept)) >= SHARD:
                yield from judged(kept)
                kept = []
        if kept:
            yield from judged(kept)

    def judged(kept: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = pa.Table.from_batches(kept)
        for s in range(0, len(rows), 2 * SHARD):
            out = Shard(rows.slice(s, 2 * SHARD), queries).beaten()
            some = np.flatnonzero(out)
            yield pa.RecordBatch.from_arrays([pa.array(queries.no[some]), pa.array(out[some])], names=["no", "strategies"])

    return map_arrow(tuples, run, "no long, strategies long")


def _signed(df: DataFrame, spec: MatchSpec) -> DataFrame:
    return df.withColumn("sig", signature(F.col("token"), spec))


def _packed(tokens: DataFrame) -> DataFrame:
    """(id, tokens): tokens (id, col, pos, token, w, sig) as one array, ordered by column and place."""
    return tokens.groupBy("id").agg(F.sort_array(F.collect_list(F.struct("col", "pos", "token", "w", "sig"))).alias("tokens"))


def _stops(tokens: DataFrame, words: DataFrame, stop: int | None) -> set[tuple[int, int, str]]:
    """Keys (coord, col, gram) of more tuples than the threshold. Only those whose tokens add up to more are counted by tuple."""
    if stop is None:
        return set()
    whole = {(0, r["col"], r["token"]) for r in words.filter(F.col("freq") > stop).select("col", "token").collect()}
    keys = words.select("col", "token", "freq", F.posexplode("sig").alias("p", "gram"))
    many = keys.groupBy("p", "col", "gram").agg(F.sum("freq").alias("n")).filter(F.col("n") > stop).select("p", "col", "gram")
    of_many = written(keys.join(many, ["p", "col", "gram"]).select("p", "gram", F.col("col").alias("__col"), F.col("token").alias("__token")), "many")
    found = tokens.join(of_many, (F.col("col") == F.col("__col")) & (F.col("token") == F.col("__token"))).select("p", "col", "gram", "id").distinct()
    return whole | {(r["p"] + 1, r["col"], r["gram"]) for r in found.groupBy("p", "col", "gram").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") > stop).collect()}


def strategy_accuracy(ref: DataFrame, inputs: DataFrame, strategies: tuple[tuple[str, dict], ...], spec: MatchSpec) -> DataFrame:
    """(strategy, profile, accuracy) for inputs (profile, input_id, seed_tid and the columns), as seed_accuracy of score_lookup gives it for k = 1 and no floor.

    strategies: names with their h and with_token.
    """
    if spec.transposition is not None or spec.c > 0:
        raise ValueError("costs with transpositions have no such floor, and a floor on similarity is not applied here")
    spark, longest = ref.sparkSession, spec.but(h=max(s["h"] for _, s in strategies), with_token=True)
    bits = [(2 << s["h"]) - 2 | s["with_token"] for _, s in strategies]
    tokens = token_table(ref, spec)
    freqs = weighted(token_frequencies(tokens), ref.agg(F.count(F.lit(1)).alias("n")), spec)
    words = written(_signed(freqs.repartition(spread(freqs), "col", "token"), longest), "words")
    named = words.select(F.col("col").alias("__col"), F.col("token").alias("__token"), F.col("weight").alias("w"), "sig")
    tuples = _packed(tokens.join(named, (F.col("col") == F.col("__col")) & (F.col("token") == F.col("__token"))))
    tuples = written(tuples.repartition(spread(tuples), "id"), "tuples")
    rows = written(inputs.withColumn("no", F.row_number().over(Window.orderBy("seed_tid", "profile")).cast("long")), "numbered")
    own = TokenWeights(words.drop("sig"), spec).attach(token_table(rows, spec, "no"))
    packed = _packed(_signed(own, longest)).withColumn("w_u", F.aggregate("tokens", F.lit(0.0), lambda s, t: s + t["w"])).filter("w_u > 0")
    seeds = tuples.select(F.col("id").alias("seed_tid"), F.col("tokens").alias("v"))
    known = packed.join(rows.select("no", "seed_tid"), F.col("id") == F.col("no")).join(seeds, "seed_tid").select("no", "seed_tid", "w_u", "tokens", "v").toArrow().sort_by("no")
    if not len(known):
        won = spark.createDataFrame([], "no long, wanted long, strategies long")
    else:
        queries = Queries(known.drop_columns("v"), known["v"].combine_chunks(), _stops(tokens, words, spec.stop_gram), bits, longest)
        lost = beaten(tuples.coalesce(max(1, min(spread(tuples), tuples.count() // 1024))), queries).groupBy("no").agg(F.bit_or("strategies").alias("strategies"))
        won = spark.createDataFrame(list(zip(queries.no.tolist(), queries.wanted.tolist(), strict=True)), "no long, wanted long").join(lost, "no", "left")
    hit = F.coalesce(F.col("wanted").bitwiseAND(F.bitwise_not(F.coalesce("strategies", F.lit(0).cast("long")))), F.lit(0).cast("long"))
    names = F.array(*(F.struct(F.lit(name).alias("strategy"), F.getbit(hit, F.lit(i)).cast("long").alias("hit")) for i, (name, _) in enumerate(strategies)))
    return rows.select("no", "profile").join(won, "no", "left").select("profile", F.inline(names)).groupBy("strategy", "profile").agg(F.round(F.avg("hit"), 6).alias("accuracy"))
