"""Queries around the experiments: ablations, other similarities as scans, distributions, ranges in time, formats, and streams with late records."""

from __future__ import annotations

import uuid
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from refmatch import catalog as C
from refmatch import oracles as O
from refmatch import workloads as W
from refmatch.functions import text as X
from refmatch.operators import dirty as D
from refmatch.operators import evaluate as E
from refmatch.operators import lookup as L
from refmatch.operators.gram_index import GramIndex
from refmatch.operators.strategies import strategy_accuracy
from refmatch.operators.weights import token_frequencies
from refmatch.sources import relations as R
from refmatch.storage import work_folder, written
from refmatch.streaming import feed as S

register, SPEC = C.register, C.SPEC


# --- the two ideas of the early-stopping lookup apart ------------------------------------------


_AS_IS = {"order": "as_is"}
C._early_query("early_fraction_as_is", "D2", _AS_IS)


@register("early_stop_as_is", O.query(*O.score_lookup("docref", **_AS_IS), O.early_stop(O.DOUBLING), C._MATCHES.replace("matches", "answers")))
def early_stop_as_is(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Early stop with probes in the order of the tuple."""
    ref, spec = C.docref(spark, sf_dir), SPEC.but(**_AS_IS)
    return L.early_stop_lookup(C.inputs_of(ref, "D2"), L.Store.build(ref, spec).saved())


@register("order_without_stop", O.query(*O.score_lookup("docref"), C._MATCHES))
def order_without_stop(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Heaviest probes first but no early stop: the answers of the scored lookup."""
    ref = C.docref(spark, sf_dir)
    return L.early_stop_lookup(C.inputs_of(ref, "D2"), L.Store.build(ref, SPEC).saved(), early=False)


@register("order_without_stop_measures", O.query(*O.score_lookup("docref")[:6], "c AS (SELECT input_id, count(*) AS c FROM scores GROUP BY input_id)", "l AS (SELECT input_id, sum(coalesce(len(tids), 0)) AS t, count(*) AS l FROM probes p LEFT JOIN idx i ON i.gram = p.gram AND i.coord = p.coord AND i.col = p.col GROUP BY input_id)",
  "SELECT count(*) AS n, 0::DOUBLE AS early_fraction, NULL::DOUBLE AS fetched_early, round(avg(coalesce(c, 0)), 6) AS fetched_late, round(avg(coalesce(t, 0)), 6) AS tids_processed, round(avg(coalesce(l, 0)), 6) AS lookups FROM inputs i LEFT JOIN c ON c.input_id = i.input_id LEFT JOIN l ON l.input_id = i.input_id"))
def order_without_stop_measures(spark: SparkSession, sf_dir: str) -> DataFrame:
    ref = C.docref(spark, sf_dir)
    return E.early_stop_measures(C.inputs_of(ref, "D2"), L.Store.build(ref, SPEC).saved(), early=False)


# --- plain edit similarities as scans ------------------------------------------------------------


_EDITS = {
    "edit_columns": [f"sims AS (SELECT input_id, r.tid, 1 - ({C._ops}) / greatest({C._len('i')}, {C._len('r')})::DOUBLE AS similarity FROM inputs i, {{rel}} r)"],
    "edit_tokens": [
        "ia AS (SELECT id, list(token ORDER BY col, pos) AS a FROM it GROUP BY id)",
        "ra AS (SELECT id, list(token ORDER BY col, pos) AS b FROM rt GROUP BY id)",
        """z AS (SELECT ia.id AS input_id, ra.id AS tid, list_sum(list_transform(range(1, greatest(len(a), len(b)) + 1), lambda i: levenshtein(coalesce(a[i], ''), coalesce(b[i], '')))) AS ops,
          greatest(list_sum(list_transform(a, lambda x: length(x))), list_sum(list_transform(b, lambda x: length(x)))) AS n FROM ia, ra)""",
        "sims AS (SELECT input_id, tid, greatest(0, 1 - ops / n::DOUBLE) AS similarity FROM z)",
    ],
}


def _edit_scan(kind: str) -> None:
    body = [x.replace("{rel}", "docref") for x in _EDITS[kind]]

    @register(f"scan_lookup_{kind}", O.query(O.base("docref"), O.dirty("docref", "S0", str(C.FEW_INPUTS)), O.prepared(), *body, O.top(3), C._MATCHES))
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        ref, spec = C.docref(spark, sf_dir), SPEC.but(k=3)
        return L.scan_lookup(C.inputs_of(ref, "S0", C.FEW_INPUTS), L.Store.build(ref, spec, index=False), kind)


def _edit_accuracy(kind: str, rel: str, mode: str, name: str) -> None:
    body = [x.replace("{rel}", rel) for x in _EDITS[kind]]

    @register(name, O.query(O.base(rel), O.dirty(rel, "S0", str(C.FEW_INPUTS), mode=mode), O.prepared(), *body, O.top(1), C._ACC))
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        ref, spec = C.RELATIONS[rel][0](spark, sf_dir), C.RELATIONS[rel][1]
        freqs = token_frequencies(X.token_table(ref, spec)) if mode == "frequency" else None
        inputs = C.inputs_of(ref, "S0", C.FEW_INPUTS, spec, mode=mode, freqs=freqs)
        return E.seed_accuracy(L.scan_lookup(inputs, L.Store.build(ref, spec, index=False), kind), inputs)


for _kind in _EDITS:
    _edit_scan(_kind)
    for _mode, _label in (("uniform", "type1"), ("frequency", "type2")):
        for _rel, _short in (("docref", ""), ("orgref", "_org")):
            _edit_accuracy(_kind, _rel, _mode, f"accuracy_{_kind}_{_label}{_short}")


# --- parameters ----------------------------------------------------------------------------------


def _floor_sweep(c: float) -> None:
    kept = f"kept AS (SELECT s.* FROM scores s JOIN wu ON wu.input_id = s.input_id WHERE score >= w_u * greatest(0, 2 * ({c} - 0.75)) - 1e-9)"
    answered = "SELECT count(*) AS n, count(m.tid) AS answered, coalesce(sum((m.tid = seed_tid)::BIGINT), 0)::BIGINT AS hits FROM inputs i LEFT JOIN matches m ON m.input_id = i.input_id AND rnk = 1"

    @register(f"floor_sweep_{round(c * 100)}", O.query(*O.score_lookup("docref")[:6], kept, O.costs("kept"), O.top(1, c), answered))
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        """How many inputs a floor on similarity leaves with an answer, and how many of these are right."""
        ref, spec = C.docref(spark, sf_dir), SPEC.but(c=c)
        inputs = C.inputs_of(ref, "D2")
        m = L.score_lookup(inputs, L.Store.build(ref, spec)).filter("rnk = 1").select(F.col("input_id").alias("__in"), "tid")
        both = inputs.join(m, F.col("input_id") == F.col("__in"), "left")
        return both.agg(F.count(F.lit(1)).alias("n"), F.count("tid").alias("answered"), F.coalesce(F.sum((F.col("tid") == F.col("seed_tid")).cast("long")), F.lit(0)).alias("hits"))


for _c in (0.0, 0.5, 0.8):
    _floor_sweep(_c)

#: Errors of one kind, missing values, which the first column never has.
_MISSING = 3


def _missing_ablation(c_ins: float) -> None:
    @register(f"cins_missing_{round(c_ins * 100)}", O.query(*O.score_lookup("docref", "M0", only=_MISSING, c_ins=c_ins), C._ACC))
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        """The insertion factor where values are missing and nothing else is wrong."""
        ref, spec = C.docref(spark, sf_dir), SPEC.but(c_ins=c_ins)
        inputs = C.inputs_of(ref, "M0", only=_MISSING)
        return E.seed_accuracy(L.score_lookup(inputs, L.Store.build(ref, spec)), inputs)


for _c in (0.0, 0.25, 0.5, 0.75, 1.0):
    _missing_ablation(_c)


@register("index_bytes", O.query(O.base("docref"), O.index(), "a AS (SELECT count(DISTINCT c) AS letters FROM (SELECT unnest(string_split(token, '')) AS c FROM vocab))",
  "SELECT count(*) AS entries, sum(freq)::BIGINT AS n_postings, (count(*) * 16 + sum(freq) * 8)::BIGINT AS bytes, any_value(letters) AS letters, count(*) < 3 * 4 * pow(any_value(letters), 4) AS below_bound FROM idx, a"))
def index_bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Size of the index: keys of a gram and its place, eight bytes a posting, against coordinates x columns x letters^q."""
    ref = C.docref(spark, sf_dir)
    letters = X.token_table(ref, SPEC).select(F.explode(F.split("token", "")).alias("c")).filter("c <> ''").agg(F.countDistinct("c").alias("letters"))
    size = GramIndex.build(ref, SPEC).rows.agg(F.count(F.lit(1)).alias("entries"), F.sum("freq").alias("n_postings"))
    bound = F.lit((SPEC.h + 1) * len(SPEC.columns)) * F.pow("letters", F.lit(SPEC.q))
    return size.join(F.broadcast(letters)).select("entries", "n_postings", (F.col("entries") * (12 + SPEC.q) + F.col("n_postings") * 8).alias("bytes"), "letters", (F.col("entries") < bound).alias("below_bound"))


# --- distributions -------------------------------------------------------------------------------


_SHARES = (0.25, 0.5, 0.75, 0.95)


@register("candidate_percentiles", O.query(*O.score_lookup("docref")[:6], "n AS (SELECT input_id, count(*) AS n FROM scores GROUP BY input_id)", "SELECT " + ", ".join(f"quantile_disc(n, {p}) AS p{round(p * 100)}" for p in _SHARES) + ", max(n) AS most FROM n"))
def candidate_percentiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How many tuples the inputs touch: by a mergeable summary, exact up to ten thousand inputs."""
    ref = C.docref(spark, sf_dir)
    store = L.Store.build(ref, SPEC)
    n = L.candidate_scores(L.probes(store.inputs(C.inputs_of(ref, "D2")), SPEC), store.index, SPEC).groupBy("input_id").agg(F.count(F.lit(1)).alias("n"))
    return n.agg(*(F.percentile_approx("n", p, 10_000).alias(f"p{round(p * 100)}") for p in _SHARES), F.max("n").alias("most"))


@register("similarity_histogram", O.query(*C._pair_sql(), O.costs("pairs"), "SELECT least(floor(round(similarity, 6) * 10), 9)::BIGINT + 1 AS bucket, count(*) AS n, round(min(similarity), 6) AS low, round(max(similarity), 6) AS high FROM sims GROUP BY 1"))
def similarity_histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Similarities of dirty tuples to their seeds, in ten buckets."""
    from refmatch.functions.kernel import with_costs

    p, spec = C._pairs(spark, sf_dir)
    s = with_costs(p, spec).select("similarity")
    bucket = F.least(F.width_bucket(F.round("similarity", 6), F.lit(0.0), F.lit(1.0), F.lit(10)), F.lit(10))
    return s.groupBy(bucket.alias("bucket")).agg(F.count(F.lit(1)).alias("n"), F.min("similarity").alias("low"), F.max("similarity").alias("high"))


@register("vocab_sketch", O.query(O.base("docref"), "SELECT col, count(*) AS n_distinct, true AS close FROM vocab GROUP BY col"))
def vocab_sketch(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distinct tokens by column, and whether the sketch's estimate (standard error 2 %) lies within a tenth."""
    t = X.token_table(C.docref(spark, sf_dir), SPEC)
    return t.groupBy("col").agg(F.countDistinct("token").alias("n_distinct"), F.approx_count_distinct("token", 0.02).alias("guess")).select("col", "n_distinct", (F.abs(F.col("guess") - F.col("n_distinct")) <= F.greatest(F.lit(1.0), F.col("n_distinct") * 0.1)).alias("close"))


@register("token_ranks", O.query(O.base("docref"), """SELECT col, token, rank() OVER f AS rk, dense_rank() OVER f AS level, round(percent_rank() OVER f, 6) AS share, lag(freq) OVER t - freq AS drop_from, first_value(token) OVER t AS most_frequent
  FROM vocab WINDOW f AS (PARTITION BY col ORDER BY freq DESC), t AS (PARTITION BY col ORDER BY freq DESC, token)"""))  # fmt: skip
def token_ranks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tokens of a column by frequency: the head that stop thresholds cut."""
    v = token_frequencies(X.token_table(C.docref(spark, sf_dir), SPEC))
    f = Window.partitionBy("col").orderBy(F.col("freq").desc())
    t = f.orderBy(F.col("freq").desc(), "token")
    return v.select("col", "token", F.rank().over(f).alias("rk"), F.dense_rank().over(f).alias("level"), F.percent_rank().over(f).alias("share"), (F.lag("freq").over(t) - F.col("freq")).alias("drop_from"), F.first("token").over(t).alias("most_frequent"))


@register("accuracy_matrix", O.query(*(f"{name}_{p} AS ({sql})" for name, p, sql in ((n, p, C.ORACLES[f"accuracy_{n}_{p}"]) for n, _ in C.STRATEGIES for p in ("d1", "d2", "d3"))),
  " UNION ALL ".join(f"SELECT '{n}' AS strategy, (SELECT accuracy FROM {n}_d1) AS d1, (SELECT accuracy FROM {n}_d2) AS d2, (SELECT accuracy FROM {n}_d3) AS d3" for n, _ in C.STRATEGIES)))
def accuracy_matrix(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Accuracy of each strategy (rows) under each profile (columns); relation, seeds and index are shared by all."""
    ref, profiles = C.docref(spark, sf_dir), ("d1", "d2", "d3")
    seeds = written(D.sample_seeds(ref, min(C.MOST_INPUTS, ref.count() // 2)), "seeds")
    rows = [D.inject_errors(seeds, D.PROFILES[p.upper()], SPEC).withColumn("profile", F.lit(p)) for p in profiles]
    cells = strategy_accuracy(ref, reduce(DataFrame.unionByName, rows), C.STRATEGIES, SPEC)
    names = spark.createDataFrame([(name,) for name, _ in C.STRATEGIES], "strategy string")
    return names.join(cells.groupBy("strategy").pivot("profile", list(profiles)).agg(F.first("accuracy")), "strategy", "left")


@register("soundex_share")
def soundex_share(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How many misspelt first words keep the sound code of the right one: what a phonetic key would find, where min-hash finds by shared grams."""
    ref = C.docref(spark, sf_dir)
    first = lambda c: F.get(F.split(F.lower(c), " "), F.lit(0))
    a = C.inputs_of(ref, "D2", only=1).select("input_id", first("a1").alias("dirty"))
    both = a.join(ref.select("tid", first("a1").alias("clean")), F.col("input_id") == F.col("tid")).filter("dirty <> clean")
    return both.agg(F.count(F.lit(1)).alias("n"), F.avg((F.soundex("dirty") == F.soundex("clean")).cast("int")).alias("same_sound"))


# --- joins ---------------------------------------------------------------------------------------


_KIND_SQL = " UNION ALL ".join(f"SELECT {i} AS col, CASE " + " ".join(f"WHEN {O._u(0, i, 'kind')} < {end} THEN {k}" for k, end in D.cumulative(i == 1)[:-1]) + " ELSE 6 END AS kind FROM docref" for i in range(1, 5))


@register("error_kind_ranges", O.query(O.REL["docref"], f"k AS ({_KIND_SQL})", "SELECT col, kind::BIGINT AS kind, count(*) AS n FROM k GROUP BY col, kind"))
def error_kind_ranges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Drawn numbers fall into the stretches of the error kinds by a range join with the twelve rows of the table of kinds."""
    rows = []
    for first in (True, False):
        low = 0.0
        for kind, high in D.cumulative(first):
            rows.append((first, kind, low, high if kind < len(D.KINDS) else 1.0))
            low = high
    kinds = spark.createDataFrame(rows, "first boolean, kind long, low double, high double")
    draws = C.docref(spark, sf_dir).select(F.inline(F.array(*(F.struct(F.lit(i).alias("col"), D.uniform(0, i, "kind").alias("u")) for i in range(1, 5)))))
    within = (F.col("first") == (F.col("col") == 1)) & (F.col("u") >= F.col("low")) & (F.col("u") < F.col("high"))
    return draws.join(F.broadcast(kinds), within).groupBy("col", "kind").agg(F.count(F.lit(1)).alias("n"))


@register("lateral_orders", "SELECT c_custkey AS custkey, n, last_order, most FROM customer, LATERAL (SELECT count(*) AS n, max(o_orderdate) AS last_order, max(o_totalprice) AS most FROM orders WHERE o_custkey = c_custkey)")
def lateral_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A correlated subquery for each customer, which the optimizer turns into one join with an aggregate."""
    c, o = R.table(spark, sf_dir, "customer").select("c_custkey"), R.table(spark, sf_dir, "orders")
    own = o.where(F.col("o_custkey") == F.col("c_custkey").outer()).select(F.count(F.lit(1)).alias("n"), F.max("o_orderdate").alias("last_order"), F.max("o_totalprice").alias("most"))
    return c.lateralJoin(own).select(F.col("c_custkey").alias("custkey"), "n", "last_order", "most")


@register("orders_of_month", "SELECT o_orderkey AS orderkey, count(*) OVER m AS n, max(o_totalprice) OVER m AS most FROM orders WINDOW m AS (PARTITION BY o_custkey ORDER BY o_orderdate RANGE BETWEEN INTERVAL 30 DAY PRECEDING AND CURRENT ROW)")
def orders_of_month(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A customer's orders in the thirty days up to each order: a frame by range of time."""
    month = "over (partition by o_custkey order by o_orderdate range between interval 30 days preceding and current row)"
    return R.table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("orderkey"), F.expr(f"count(1) {month}").alias("n"), F.expr(f"max(o_totalprice) {month}").alias("most"))


@register("shipping_months", "SELECT date_trunc('month', o_orderdate)::TIMESTAMP AS month, count(*) AS n, min(date_diff('day', o_orderdate::DATE, l_shipdate::DATE)) AS soonest, max(date_diff('day', o_orderdate::DATE, l_shipdate::DATE)) AS latest FROM orders JOIN lineitem ON l_orderkey = o_orderkey GROUP BY 1")
def shipping_months(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = R.table(spark, sf_dir, "orders").select("o_orderkey", "o_orderdate")
    li = R.table(spark, sf_dir, "lineitem").select("l_orderkey", "l_shipdate")
    days = F.datediff("l_shipdate", "o_orderdate")
    return o.join(li, F.col("o_orderkey") == F.col("l_orderkey")).groupBy(F.date_trunc("month", "o_orderdate").alias("month")).agg(F.count(F.lit(1)).alias("n"), F.min(days).alias("soonest"), F.max(days).alias("latest"))


# --- formats and sinks -------------------------------------------------------------------------------


@register("props_parsed", """SELECT event_type, count(*) AS n, max((props->>'$.k')::BIGINT) AS most, count(*) FILTER (json_valid(props)) AS parsed FROM events GROUP BY event_type""")
def props_parsed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Properties under a schema, written as JSON again and parsed once more."""
    e = R.table(spark, sf_dir, "events").select("event_type", F.from_json("props", "k long").alias("p"))
    again = F.from_json(F.to_json("p"), "k long")
    return e.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.max("p.k").alias("most"), F.sum(again.eqNullSafe(F.col("p")).cast("long")).alias("parsed"))


@register("review_queue", O.query(*O.score_lookup("docref", "D3"), C._ROUTES, "SELECT route, count(*) AS n, min(input_id) AS first FROM routes GROUP BY route"))
def review_queue(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Routed records as JSON lines, a folder for each route: the queue that people review is one of them."""
    ref, out = C.docref(spark, sf_dir), f"{work_folder(spark)}/queue-{uuid.uuid4().hex[:8]}"
    L.clean(C.inputs_of(ref, "D3"), L.Store.build(ref, SPEC), 0.75).write.partitionBy("route").json(out)
    queue = spark.read.schema("input_id long, tid long, similarity double, route string").json(out)
    return queue.groupBy("route").agg(F.count(F.lit(1)).alias("n"), F.min("input_id").alias("first"))


@register("text_round_trip", O.query(O.REL["suppref"], "SELECT tid, a1, a2, a3 FROM suppref"))
def text_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The relation as lines of text, read back by position."""
    path = f"{work_folder(spark)}/lines-{uuid.uuid4().hex[:8]}"
    R.suppref(spark, sf_dir).select(F.concat_ws("\t", F.col("tid").cast("string"), "a1", "a2", "a3")).write.text(path)
    part = F.split("value", "\t")
    return spark.read.text(path).select(part[0].cast("long").alias("tid"), part[1].alias("a1"), part[2].alias("a2"), part[3].alias("a3"))


def _values(rows: list[tuple]) -> str:
    return ", ".join("(" + ", ".join("NULL" if v is None else str(v) if isinstance(v, int) else f"'{v}'" for v in r) + ")" for r in rows)


O.REL["orgs"] = f"orgs AS (SELECT tid::BIGINT AS tid, a1, a2, a3, a4 FROM (VALUES {_values(R.ORGS)}) AS v(tid, a1, a2, a3, a4))"


@register("toy_matches", O.query(O.base("orgs"), f"inputs AS (SELECT input_id::BIGINT AS input_id, a1, a2, a3, a4 FROM (VALUES {_values(R.ORG_INPUTS)}) AS v(input_id, a1, a2, a3, a4))", O.prepared(), "pairs AS (SELECT input_id, tid FROM inputs, orgs)", O.costs("pairs"), O.top(3), C._MATCHES))
def toy_matches(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The toy relation and its inputs as rows of a statement, all compared."""
    named = lambda key, rows: spark.sql(f"SELECT CAST({key} AS BIGINT) AS {key}, a1, a2, a3, a4 FROM VALUES {_values(rows)} AS v({key}, a1, a2, a3, a4)")
    return L.scan_lookup(named("input_id", R.ORG_INPUTS), L.Store.build(named("tid", R.ORGS), SPEC.but(k=3), index=False))


@register("sql_similarity", O.query(*C._pair_sql(), O.costs("pairs"), "SELECT input_id, tid, round(similarity, 6) AS similarity FROM sims"))
def sql_similarity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The similarity as a function of SQL statements."""
    from refmatch import sqlapi

    pairs, spec = C._pairs(spark, sf_dir)
    spark.udf.register("transform_cost", sqlapi.cost_function(spec))
    view = f"pairs_{uuid.uuid4().hex[:8]}"
    pairs.createOrReplaceTempView(view)
    return spark.sql(f"SELECT input_id, tid, CASE WHEN w_u > 0 THEN 1 - least(transform_cost(u, v) / w_u, 1) ELSE 0 END AS similarity FROM {view}")


# --- streams ------------------------------------------------------------------------------------------


#: Parts in which the feed arrives; each part has records of all dates.
_PARTS, _DELAY_DAYS = 3, 30


@register("stream_late", O.query(*W._FEED, f"p AS (SELECT order_id, ts, order_id % {_PARTS} AS part FROM feed)", "m AS (SELECT part, max(max(ts)) OVER (ORDER BY part ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS mark FROM p GROUP BY part)",
  f"SELECT coalesce(ts < mark - INTERVAL {_DELAY_DAYS} DAY, false) AS late, count(*) AS n, min(order_id) AS first FROM p JOIN m ON m.part = p.part GROUP BY 1"))
def stream_late(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The feed in parts, each a run of the stream from where the last one ended: records far behind the newest seen before go to review."""
    base = f"{work_folder(spark)}/late-{uuid.uuid4().hex[:8]}"
    rows = W.written(W.dirty_feed(spark, sf_dir), "feed")
    for part in range(_PARTS):
        rows.filter(F.col("input_id") % _PARTS == part).write.mode("append").parquet(f"{base}/in")
        S.split_late(S.read_feed(spark, f"{base}/in", None), f"{base}/out", f"{base}/state", _DELAY_DAYS * 86_400).awaitTermination()
    return spark.read.parquet(f"{base}/out").groupBy(F.col("late").cast("boolean").alias("late")).agg(F.count(F.lit(1)).alias("n"), F.min("input_id").alias("first"))


_ROUTE = "CASE WHEN a4 IS NULL THEN 'review' ELSE 'corrected' END"


@register("stream_sliding", O.query(*W._FEED, f"SELECT time_bucket(INTERVAL 1 DAY, ts) - to_days(d::INT) AS start, {_ROUTE} AS route, count(*) AS n FROM feed, (SELECT unnest(range(0, 7)) AS d) GROUP BY 1, 2"))
def stream_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Records of the seven days from each day on, by a stream; records without a code wait for review."""
    counts = S.windowed_counts(W._stream(spark, sf_dir).withColumn("route", F.expr(_ROUTE)), "sliding").select(F.col("w.start").alias("start"), "route", "n")
    return S.run_to_table(counts, f"{work_folder(spark)}/sliding-{uuid.uuid4().hex[:8]}", "complete")


@register("stream_tally", O.query(*W._FEED, f"SELECT user_id, count(*) AS n, sum(({_ROUTE} = 'corrected')::BIGINT)::BIGINT AS corrected FROM (SELECT *, input_id AS user_id FROM feed) GROUP BY user_id"))
def stream_tally(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each user's records and corrections, kept as the state of a stream: the last state is the whole."""
    states = S.run_to_table(S.user_tally(W._stream(spark, sf_dir).withColumn("route", F.expr(_ROUTE))), f"{work_folder(spark)}/tally-{uuid.uuid4().hex[:8]}", "update")
    return states.groupBy("user_id").agg(F.max("n").alias("n"), F.max("corrected").alias("corrected"))
