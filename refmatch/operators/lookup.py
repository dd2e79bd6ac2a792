"""Lookups: the k most similar reference tuples of each input tuple, set at a time."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from refmatch.functions import similarity as S
from refmatch.functions.kernel import with_costs
from refmatch.functions.text import signature_rows
from refmatch.spec import MatchSpec, adjustment, score_floor_factor
from refmatch.storage import spread, written

from .gram_index import KEY, GramIndex
from .weights import TokenWeights, prepared


#: Inputs up to which a scan sends them all to the reference's partitions at once; more go in blocks of so many.
BROADCAST_ROWS = 2_000_000


@dataclass
class Store:
    """A reference relation made ready: its tuples with weighted tokens, its weights, and its index."""

    ref: DataFrame
    weights: TokenWeights
    tuples: DataFrame  # id, tokens, w_u
    spec: MatchSpec
    index: GramIndex | None = None

    @classmethod
    def build(cls, ref: DataFrame, spec: MatchSpec, index: bool = True, weights: TokenWeights | None = None) -> Store:
        weights = weights or TokenWeights.build(ref, spec)
        return cls(ref, weights, prepared(ref, weights), spec, GramIndex.build(ref, spec) if index else None)

    def saved(self) -> Store:
        """The same with weights, tuples and index as tables, for many lookups."""
        w = TokenWeights(written(self.weights.vocab, "vocab"), self.spec, self.weights.mode, self.weights.buckets)
        index = self.index and self.index.saved()
        return Store(self.ref, w, written(self.tuples.repartition(spread(self.tuples), "id"), "tuples"), self.spec, index)

    def inputs(self, inputs: DataFrame) -> DataFrame:
        """input_id, u (weighted tokens), w_u."""
        return prepared(inputs, self.weights, "input_id").select(F.col("id").alias("input_id"), F.col("tokens").alias("u"), "w_u")


def top_k(scored: DataFrame, spec: MatchSpec) -> DataFrame:
    """matches (input_id, rnk, tid, similarity): similarity c or more, best first, ties by tid."""
    rounded = scored.withColumn("similarity", F.round("similarity", 9))
    ranked = rounded.withColumn("rnk", F.row_number().over(Window.partitionBy("input_id").orderBy(F.col("similarity").desc(), "tid")))
    if spec.k is not None:
        ranked = ranked.filter(F.col("rnk") <= spec.k)
    if spec.c > 0:
        # Above the window: below it the filter would work out every similarity a second time.
        ranked = ranked.filter(F.col("similarity") >= spec.c)
    return ranked.select("input_id", "rnk", "tid", "similarity")


def scan_lookup(inputs: DataFrame, store: Store, similarity: str = "transform") -> DataFrame:
    """Baseline: every input against every reference tuple. The inputs, a stated query set, are sent to the reference's partitions, in blocks of BROADCAST_ROWS."""
    spec, n = store.spec, inputs.count()
    if n > BROADCAST_ROWS:
        blocks = -(-n // (BROADCAST_ROWS // 2))
        return reduce(DataFrame.unionByName, (scan_lookup(inputs.filter(F.pmod(F.xxhash64("input_id"), F.lit(blocks)) == b), store, similarity) for b in range(blocks)))
    u = store.inputs(inputs)
    if similarity in ("transform", "edit_tokens"):
        v = store.tuples.select(F.col("id").alias("tid"), F.col("tokens").alias("v"))
        both = v.join(F.broadcast(u))
        if similarity == "transform":
            return top_k(with_costs(both, spec).select("input_id", "tid", "similarity"), spec)
        value = S.edit_tokens(F.col("u"), F.col("v"))
    else:
        names = list(spec.columns)
        a = inputs.select("input_id", *(F.col(c).alias(f"__{c}") for c in names))
        both = store.ref.select("tid", *names).join(F.broadcast(a))
        fn = {"edit_string": S.edit_string, "edit_columns": S.edit_columns}[similarity]
        value = fn([F.col(f"__{c}") for c in names], [F.col(c) for c in names])
    return top_k(both.select("input_id", "tid", value.alias("similarity")), spec)


def probes(u: DataFrame, spec: MatchSpec) -> DataFrame:
    """input_id, col, token, coord, gram, w, rnk, w_before, w_after, w_u: grams to look up in the order of spec. Weightless ones are left out."""
    rows = u.select("input_id", "w_u", F.explode("u").alias("t")).select("input_id", "w_u", F.col("t.col").alias("col"), F.col("t.pos").alias("__pos"), F.col("t.token").alias("token"), F.col("t.w").alias("__w"), F.inline(signature_rows(F.col("t.token"), spec)))
    rows = rows.withColumn("w", F.col("__w") * F.col("share")).filter("w > 0").drop("__w", "share")
    keys = ("col", "__pos", "coord") if spec.order == "as_is" else (F.round("w", 9).desc(), "col", "token", "coord")
    order = Window.partitionBy("input_id").orderBy(*keys)
    total = F.sum("w").over(Window.partitionBy("input_id"))
    seen = F.sum("w").over(order.rowsBetween(Window.unboundedPreceding, Window.currentRow))
    return rows.select("input_id", "col", "token", "coord", "gram", "w", F.row_number().over(order).alias("rnk"), (seen - F.col("w")).alias("w_before"), (total - seen).alias("w_after"), "w_u")


def hits(p: DataFrame, index: GramIndex) -> DataFrame:
    """Probes with each tuple of the lists that they find; stop grams find none.

    Probes are dealt by input first: beside an index small enough to be sent
    around, scores then add up where the lists are unfolded.
    """
    found = index.rows.filter("tids is not null").select(*KEY, "tids", "freq")
    return p.repartition(spread(p), "input_id").join(found, KEY).select("input_id", "rnk", "w", "w_after", "w_u", "coord", "freq", F.explode("tids").alias("tid"))


def candidate_scores(p: DataFrame, index: GramIndex, spec: MatchSpec, admission: bool = False) -> DataFrame:
    """scores (input_id, tid, score, first_rnk, w_u).

    With admission, a tuple first met at a probe after which too little weight is
    left to reach the floor is not taken up.
    """
    out = hits(p, index).groupBy("input_id", "tid").agg(F.sum("w").alias("score"), F.min(F.struct("rnk", (F.col("w") + F.col("w_after")).alias("left"))).alias("first"), F.first("w_u").alias("w_u"))
    if admission:
        out = out.filter(F.col("first.left") >= F.col("w_u") * score_floor_factor(spec) - 1e-9)
    return out.select("input_id", "tid", "score", F.col("first.rnk").alias("first_rnk"), "w_u")


def candidates(scores: DataFrame, spec: MatchSpec) -> DataFrame:
    return scores.filter(F.col("score") >= F.col("w_u") * score_floor_factor(spec) - 1e-9)


def floor_candidates(p: DataFrame, index: GramIndex, spec: MatchSpec) -> DataFrame:
    """candidates (input_id, tid, score) of an index without stop grams, the same as by candidate_scores, with fewer lists gathered.

    Probes that weigh less than the floor together cannot bring a tuple to it.
    So of each input the probes with the longest lists find no tuples while
    their sum stays below the floor; what the others find gets their weight
    afterwards, from the tuple's own keys.
    """
    keys = written(index.rows.select(*KEY, "freq", "tids", F.monotonically_increasing_id().alias("key")), "keys")
    known = p.join(keys.select(*KEY, "freq", "key"), KEY).select("input_id", "w", "w_u", "freq", "key")
    longest = Window.partitionBy("input_id").orderBy(F.col("freq").desc(), "key").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    floor = F.col("w_u") * score_floor_factor(spec)
    known = written(known.withColumn("finds", F.sum("w").over(longest) >= floor - 1e-6), "found")
    met = known.filter("finds").join(keys.select(F.col("key").alias("__key"), "tids"), F.col("key") == F.col("__key")).select("input_id", "w", "w_u", F.explode("tids").alias("tid"))
    met = met.groupBy("input_id", "tid").agg(F.sum("w").alias("w"), F.first("w_u").alias("w_u"))
    rest = known.filter("not finds").groupBy("input_id").agg(F.collect_list(F.struct("key", "w")).alias("rest"), F.sum("w").alias("w_rest")).withColumnRenamed("input_id", "__in")
    met = met.join(rest, F.col("input_id") == F.col("__in"), "left").filter(F.col("w") + F.coalesce("w_rest", F.lit(0.0)) >= floor - 1e-6)
    own = keys.join(known.filter("not finds").select("key").distinct(), "key", "left_semi").select("key", F.explode("tids").alias("__tid")).groupBy("__tid").agg(F.collect_list("key").alias("own"))
    both = met.join(own, F.col("tid") == F.col("__tid"), "left")
    added = F.aggregate(F.coalesce("rest", F.expr("cast(array() as array<struct<key:bigint,w:double>>)")), F.lit(0.0), lambda s, r: s + F.when(F.array_contains(F.coalesce("own", F.expr("cast(array() as array<bigint>)")), r["key"]), r["w"]).otherwise(0.0))
    return candidates(both.select("input_id", "tid", (F.col("w") + added).alias("score"), "w_u"), spec)


def verified(pairs: DataFrame, u: DataFrame, store: Store) -> DataFrame:
    """(input_id, tid, similarity): exact similarity of candidate pairs."""
    v = store.tuples.select(F.col("id").alias("__tid"), F.col("tokens").alias("v"))
    both = pairs.select("input_id", "tid").repartition(spread(pairs), "tid").join(v, F.col("tid") == F.col("__tid")).join(u.select(F.col("input_id").alias("__in"), "u", "w_u"), F.col("input_id") == F.col("__in"))
    return with_costs(both, store.spec).select("input_id", "tid", "similarity")


def bound_ordered(scores: DataFrame, u: DataFrame, store: Store) -> DataFrame:
    """(input_id, tid, similarity) of the candidates that can be among the k best: those of the best scores are compared first.

    What a tuple's score allows its similarity to be, like a floor on scores read
    the other way round, must reach the k-th similarity found among the leaders;
    all others are left out. With the safe bound, which scores do not give, or
    k = None all candidates are compared.
    """
    spec = store.spec
    if spec.bound != "printed" or spec.k is None or spec.adjust == "none":
        return verified(scores, u, store)
    order = Window.partitionBy("input_id").orderBy(F.round("score", 9).desc(), "tid")
    limit = F.lit((2.0 if spec.with_token else 1.0) * 2.0 / spec.q) * F.col("score") / F.col("w_u") + adjustment(spec.q)
    ranked = written(scores.select("input_id", "tid", limit.alias("limit"), F.row_number().over(order).alias("rk")), "ranked")
    leaders = written(verified(ranked.filter(F.col("rk") <= spec.k), u, store), "leaders")
    least = leaders.groupBy(F.col("input_id").alias("__in")).agg(F.min("similarity").alias("least"))
    others = ranked.filter(F.col("rk") > spec.k).join(least, (F.col("input_id") == F.col("__in")) & (F.col("limit") >= F.col("least") - 1e-9))
    return leaders.unionByName(verified(others, u, store))


def score_lookup(inputs: DataFrame, store: Store, admission: bool = True, ordered: bool = True) -> DataFrame:
    """All probes are looked up, candidates above the floor verified (ordered: in order of what their scores allow), the best kept."""
    spec, u = store.spec, written(store.inputs(inputs), "inputs")
    if spec.stop_gram is None and score_floor_factor(spec) > 0:
        scores = floor_candidates(probes(u, spec), store.index, spec)
    else:
        scores = candidates(candidate_scores(probes(u, spec), store.index, spec, admission), spec)
    if not ordered:
        return top_k(verified(scores, u, store), spec)
    if "w_u" not in scores.columns:
        scores = scores.join(u.select(F.col("input_id").alias("__i"), "w_u"), F.col("input_id") == F.col("__i")).drop("__i")
    return top_k(bound_ordered(scores, u, store), spec)


def fetch_test(s_k: Column, s_next: Column, w_seen: Column, w_all: Column) -> Column:
    """Does the k-th leader's score, extrapolated, exceed the best that an outsider can reach?"""
    return F.coalesce((w_seen > 0) & (s_k / w_seen * w_all > s_next + (w_all - w_seen) + 1e-12), F.lit(False))


def outsider_bound(s_next: Column, gram_next: Column, w_seen: Column, w_all: Column, open_weight: Column, w_u: Column, spec: MatchSpec) -> Column:
    """Similarity that no tuple outside the leaders exceeds: as published, or (safe) by the gram part of each token alone."""
    if spec.bound == "printed":
        return (s_next + w_all - w_seen) / w_u
    part = F.lit(2.0 if spec.with_token else 1.0)
    best = F.least(w_u, part * gram_next + open_weight)
    return F.lit(2.0 / spec.q) * best / w_u + 2 * adjustment(spec.q)


def schedule(longest: int, kind: str) -> list[tuple[int, int]]:
    """Slices (from, to] of probe ranks: one by one, or doubling."""
    out, at = [], 0
    while at < longest:
        to = at + 1 if kind == "unit" or at == 0 else 2 * at
        out.append((at, min(to, longest)))
        at = to
    return out


def early_stop_lookup(inputs: DataFrame, store: Store, kind: str = "geometric", counters: bool = False, early: bool = True) -> DataFrame:
    """Heaviest probes first (unless spec orders them otherwise); an input is answered as soon as its leaders are proved.

    Each round looks up the next slice of probes of the inputs that are still
    open and adds to their scores. Leaders that pass the fetching test are
    compared exactly, and if the stopping test holds the input is closed; what is
    still open at the end (with k = None every input) is verified like a plain
    scored lookup. Gives matches,
    or with counters one row an input (lookups, tids_processed, fetched,
    stopped_early).
    """
    spec, k = store.spec, store.spec.k or 1
    u = written(store.inputs(inputs), "inputs")
    p = written(probes(u, spec), "probes")
    longest = p.agg(F.max("rnk")).first()[0] or 0
    open_ids, scores, done, log = u.select("input_id", "w_u"), None, [], []
    ends = written(p.groupBy("input_id").agg(F.sum("w").alias("w_all")), "ends")
    for a, b in schedule(longest, kind):
        own = p.filter((F.col("rnk") > a) & (F.col("rnk") <= b)).join(open_ids.select("input_id"), "input_id", "left_semi")
        new = hits(own, store.index).select("input_id", "tid", "w", F.when(F.col("coord") == 0, 0.0).otherwise(F.col("w")).alias("g"))
        if counters:
            log.append(own.join(store.index.rows.select(*KEY, "freq", F.col("tids").isNotNull().alias("listed")), KEY, "left").groupBy("input_id").agg(F.count(F.lit(1)).alias("lookups"), F.coalesce(F.sum(F.when(F.col("listed"), F.col("freq"))), F.lit(0)).alias("tids_processed")))
        if scores is not None:
            new = new.unionByName(scores.join(open_ids.select("input_id"), "input_id", "left_semi"))
        scores = written(new.groupBy("input_id", "tid").agg(F.sum("w").alias("w"), F.sum("g").alias("g")), "scores")
        if b >= longest:
            break
        if spec.k is None or not early:
            continue  # all matches are asked for: no leader proves that there are no others
        order = Window.partitionBy("input_id").orderBy(F.round("w", 9).desc(), "tid")
        ranked = scores.withColumn("rk", F.row_number().over(order))
        lead = ranked.groupBy("input_id").agg(F.max(F.when(F.col("rk") == k, F.col("w"))).alias("s_k"), F.coalesce(F.max(F.when(F.col("rk") == k + 1, F.col("w"))), F.lit(0.0)).alias("s_next"), F.coalesce(F.max(F.when(F.col("rk") > k, F.col("g"))), F.lit(0.0)).alias("g_next"))
        # The weight seen stands in the probe of this rank; an input without one has used all its probes.
        state = p.filter(F.col("rnk") == b).select(F.col("input_id").alias("__in"), (F.col("w_before") + F.col("w")).alias("seen"))
        now = lead.join(open_ids, "input_id").join(ends, "input_id").join(state, F.col("input_id") == F.col("__in"), "left").withColumn("w_seen", F.coalesce("seen", "w_all")).drop("__in", "seen").withColumn("open_weight", F.lit(0.0))
        if spec.bound != "printed":
            grams_open = F.sum(F.when((F.col("rnk") > b) & (F.col("coord") > 0), 1).otherwise(0))
            per_token = p.join(open_ids.select("input_id"), "input_id", "left_semi").groupBy("input_id", "col", "token").agg(grams_open.alias("left"), F.sum("w").alias("tw"))
            unfinished = per_token.groupBy("input_id").agg(F.sum(F.when(F.col("left") > 0, F.col("tw")).otherwise(0.0)).alias("open_weight"))
            now = now.drop("open_weight").join(unfinished, "input_id")
        tested = now.filter(fetch_test(F.col("s_k"), F.col("s_next"), F.col("w_seen"), F.col("w_all")))
        limit = outsider_bound(F.col("s_next"), F.col("g_next"), F.col("w_seen"), F.col("w_all"), F.col("open_weight"), F.col("w_u"), spec)
        limits = tested.select("input_id", limit.alias("limit"))
        leaders = written(ranked.filter(F.col("rk") <= k).join(limits, "input_id").select("input_id", "tid", "limit"), "tested")
        sims = written(verified(leaders, u, store).join(leaders, ["input_id", "tid"]).select("input_id", "tid", "similarity", "limit"), "fetched")
        closed = sims.groupBy("input_id").agg(F.min(F.col("similarity") - F.col("limit")).alias("room")).filter("room >= -1e-9").select("input_id")
        log.append(sims.groupBy("input_id").agg(F.count(F.lit(1)).alias("fetched")))
        done.append(sims.join(closed, "input_id", "left_semi").select("input_id", "tid", "similarity"))
        open_ids = written(open_ids.join(closed, "input_id", "left_anti"), "open")
        if open_ids.isEmpty():
            break
    proved = None
    for d in done:
        proved = d if proved is None else proved.unionByName(d)
    rest = None
    if scores is not None:
        left = scores.join(open_ids, "input_id").filter(F.col("w") >= F.col("w_u") * score_floor_factor(spec) - 1e-9).select("input_id", "tid", F.col("w").alias("score"), "w_u")
        # Counters are those of the published procedure, which compares every candidate.
        rest = None if counters else bound_ordered(left, u, store)
        log.append(left.groupBy("input_id").agg(F.count(F.lit(1)).alias("fetched")))
    if counters:
        total = None
        for part in log:
            for c in ("lookups", "tids_processed", "fetched"):
                if c not in part.columns:
                    part = part.withColumn(c, F.lit(0).cast("long"))
            part = part.select("input_id", "lookups", "tids_processed", "fetched")
            total = part if total is None else total.unionByName(part)
        summed = total.groupBy("input_id").agg(*(F.sum(c).alias(c) for c in ("lookups", "tids_processed", "fetched")))
        still = open_ids.select("input_id", F.lit(False).alias("stopped_early"))
        return u.select("input_id").join(summed, "input_id", "left").join(still, "input_id", "left").select("input_id", *(F.coalesce(c, F.lit(0)).cast("long").alias(c) for c in ("lookups", "tids_processed", "fetched")), F.coalesce("stopped_early", F.lit(True)).alias("stopped_early"))
    scored = proved if rest is None else rest if proved is None else proved.unionByName(rest)
    return top_k(scored if scored is not None else u.select("input_id", F.lit(0).cast("long").alias("tid"), F.lit(-1.0).alias("similarity")).filter("false"), spec)


def exact_lookup(inputs: DataFrame, ref: DataFrame, spec: MatchSpec) -> DataFrame:
    """Inputs that equal a reference tuple in every column, nulls included: (input_id, tid)."""
    r = ref.select("tid", *(F.col(c).alias(f"__{c}") for c in spec.columns))
    same = F.lit(True)
    for c in spec.columns:
        same = same & F.col(c).eqNullSafe(F.col(f"__{c}"))
    return inputs.join(r, same).groupBy("input_id").agg(F.min("tid").alias("tid"))


def prefix_lookup(inputs: DataFrame, ref: DataFrame, column: str, size: int) -> DataFrame:
    """(input_id, tid, column): reference tuples whose column begins like the input's, as an ordinary index finds them."""
    r = ref.select("tid", F.substring(F.lower(column), 1, size).alias("__start"))
    return inputs.select("input_id", F.substring(F.lower(column), 1, size).alias("start")).join(r, F.col("start") == F.col("__start")).select("input_id", "tid", "start")


def token_overlap_lookup(inputs: DataFrame, store: Store) -> DataFrame:
    """Baseline: share of the input's weight in tokens that the tuple has too, whatever the order."""
    u = store.inputs(inputs)
    a = u.select("input_id", "w_u", F.explode("u").alias("t")).select("input_id", "w_u", F.col("t.col").alias("col"), F.col("t.token").alias("token"), F.col("t.w").alias("w"))
    b = store.tuples.select(F.col("id").alias("tid"), F.explode("tokens").alias("t")).select("tid", F.col("t.col").alias("col"), F.col("t.token").alias("token"))
    return top_k(a.join(b, ["col", "token"]).groupBy("input_id", "tid").agg((F.sum("w") / F.first("w_u")).alias("similarity")), store.spec)


def clean(inputs: DataFrame, store: Store, load_threshold: float) -> DataFrame:
    """routes (input_id, route, tid, similarity): valid if a tuple equals the input, corrected if one is similar enough, else review."""
    spec = store.spec
    valid = exact_lookup(inputs, store.ref, spec)
    rest = inputs.join(valid.select("input_id"), "input_id", "left_anti")
    best = score_lookup(rest, Store(store.ref, store.weights, store.tuples, spec.but(k=1), store.index)).select(F.col("input_id").alias("__in"), F.col("tid"), "similarity")
    corrected = F.coalesce(F.col("similarity") >= load_threshold, F.lit(False))
    routed = rest.select("input_id").join(best, F.col("input_id") == F.col("__in"), "left").select("input_id", F.when(corrected, "corrected").otherwise("review").alias("route"), F.when(corrected, F.col("tid")).alias("tid"), F.coalesce("similarity", F.lit(0.0)).alias("similarity"))
    return routed.unionByName(valid.select("input_id", F.lit("valid").alias("route"), "tid", F.lit(1.0).alias("similarity")))


def clean_repeats(inputs: DataFrame, store: Store, load_threshold: float) -> DataFrame:
    """clean for feeds that bring the same tuple again and again: each distinct tuple is looked up once, its route goes to every record that has it."""
    names = list(store.spec.columns)
    heads = written(inputs.groupBy(*names).agg(F.min("input_id").alias("input_id")), "heads")
    routed = clean(heads, store, load_threshold)
    named = heads.select(F.col("input_id").alias("__head"), *(F.col(c).alias(f"__{c}") for c in names))
    known = named.join(routed, F.col("__head") == F.col("input_id")).drop("input_id")
    same = F.lit(True)
    for c in names:
        same = same & F.col(c).eqNullSafe(F.col(f"__{c}"))
    return inputs.join(known, same).select("input_id", "route", "tid", "similarity")


def probe_trace(p: DataFrame, index: GramIndex) -> DataFrame:
    """input_id, rnk, s_k, s_next, w_seen, w_all, fetch: what the fetching test sees after each probe (k = 1), all inputs at once.

    A tuple's score after probe r is the sum over its hits up to r; probes of an
    input are few, so a tuple's hits are one short array.
    """
    seen = p.select(F.col("input_id").alias("__in"), F.col("rnk").alias("__rnk"), (F.col("w_before") + F.col("w")).alias("w_seen"), (F.col("w_before") + F.col("w") + F.col("w_after")).alias("w_all"))
    last = p.groupBy("input_id").agg(F.max("rnk").alias("last"))
    by_tuple = hits(p, index).groupBy("input_id", "tid").agg(F.collect_list(F.struct("rnk", "w")).alias("h"), F.min("rnk").alias("first")).join(last, "input_id")
    steps = by_tuple.select("input_id", "tid", "h", F.explode(F.sequence("first", "last")).alias("rnk"))
    score = F.aggregate("h", F.lit(0.0), lambda s, x: s + F.when(x["rnk"] <= F.col("rnk"), x["w"]).otherwise(0.0))
    two = Window.partitionBy("input_id", "rnk").orderBy(F.round("score", 9).desc(), "tid")
    ranked = steps.select("input_id", "tid", "rnk", score.alias("score")).withColumn("rk", F.row_number().over(two)).filter("rk <= 2")
    lead = ranked.groupBy("input_id", "rnk").agg(F.max(F.when(F.col("rk") == 1, F.col("score"))).alias("s_k"), F.coalesce(F.max(F.when(F.col("rk") == 2, F.col("score"))), F.lit(0.0)).alias("s_next"))
    both = lead.join(seen, (F.col("input_id") == F.col("__in")) & (F.col("rnk") == F.col("__rnk")))
    return both.select("input_id", "rnk", "s_k", "s_next", "w_seen", "w_all", fetch_test(F.col("s_k"), F.col("s_next"), F.col("w_seen"), F.col("w_all")).alias("fetch"))
