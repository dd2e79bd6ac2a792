"""Queries around the lookups: relational operators, feeds of dirty records, reports, formats and streams."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from refmatch import catalog as C
from refmatch import oracles as O
from refmatch.functions import text as X
from refmatch.operators import dirty as D
from refmatch.operators import evaluate as E
from refmatch.operators import lookup as L
from refmatch.operators.gram_index import GramIndex
from refmatch.plans.planner import lookup
from refmatch.sources import relations as R
from refmatch.spec import STRATEGIES
from refmatch.storage import work_folder, written
from refmatch.streaming import feed as S

register, SPEC = C.register, C.SPEC


# --- reports over errors and matches --------------------------------------------------------

_MIX = [O.REL["docref"], O.dirty("docref", "D2", O.half("docref")), "k AS (SELECT a3, c AS col, substr(kinds, c, 1)::BIGINT AS kind FROM inputs, (SELECT unnest(range(1, 5)) AS c))"]


def _mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = C.inputs_of(C.docref(spark, sf_dir), "D2").select("a3", F.posexplode("kinds").alias("p", "kind"))
    return rows.select("a3", (F.col("p") + 1).alias("col"), "kind")


@register("grouping_sets", O.query(*_MIX, "SELECT col, kind, count(*) AS n, grouping(col) * 2 + grouping(kind) AS level FROM k GROUP BY GROUPING SETS ((col, kind), (col), (kind), ())"))
def grouping_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = _mix(spark, sf_dir)
    sets = [[F.col("col"), F.col("kind")], [F.col("col")], [F.col("kind")], []]
    return rows.groupingSets(sets, "col", "kind").agg(F.count(F.lit(1)).alias("n"), F.grouping_id("col", "kind").alias("level"))


@register("cube_errors", O.query(*_MIX, "SELECT col, kind, count(*) AS n FROM k GROUP BY CUBE (col, kind)"))
def cube_errors(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _mix(spark, sf_dir).cube("col", "kind").agg(F.count(F.lit(1)).alias("n"))


@register("rollup_errors", O.query(*_MIX, "SELECT col, kind, count(*) AS n FROM k GROUP BY ROLLUP (col, kind)"))
def rollup_errors(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _mix(spark, sf_dir).rollup("col", "kind").agg(F.count(F.lit(1)).alias("n"))


@register("pivot_errors", O.query(*_MIX, "SELECT col, " + ", ".join(f"count(*) FILTER (kind = {i}) AS kind_{i}" for i in range(7)) + " FROM k GROUP BY col"))
def pivot_errors(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = _mix(spark, sf_dir).groupBy("col").pivot("kind", list(range(7))).agg(F.count(F.lit(1)))
    return out.select("col", *(F.coalesce(F.col(str(i)), F.lit(0)).alias(f"kind_{i}") for i in range(7)))


_TOP3 = [*O.score_lookup("docref", k=3)]


@register("window_gaps", O.query(*_TOP3, "SELECT input_id, rnk, round(similarity - lead(similarity) OVER (PARTITION BY input_id ORDER BY rnk), 6) AS gap, ntile(4) OVER (ORDER BY similarity, input_id, rnk) AS quartile FROM matches"))
def window_gaps(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How far each match stands above the next: a small gap marks a doubtful answer."""
    ref, spec = C.docref(spark, sf_dir), SPEC.but(k=3)
    m = L.score_lookup(C.inputs_of(ref, "D2"), L.Store.build(ref, spec))
    gap = F.col("similarity") - F.lead("similarity").over(Window.partitionBy("input_id").orderBy("rnk"))
    return m.select("input_id", "rnk", gap.alias("gap"), F.ntile(4).over(Window.orderBy("similarity", "input_id", "rnk")).alias("quartile"))


@register("topk_tokens", O.query(O.base("docref"), "SELECT col, token, freq, rk FROM (SELECT *, row_number() OVER (PARTITION BY col ORDER BY freq DESC, token) AS rk FROM vocab) WHERE rk <= 5"))
def topk_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    from refmatch.operators.weights import token_frequencies

    f = token_frequencies(X.token_table(C.docref(spark, sf_dir), SPEC))
    return f.withColumn("rk", F.row_number().over(Window.partitionBy("col").orderBy(F.col("freq").desc(), "token"))).filter("rk <= 5")


@register("setops_candidates", O.query(*O.score_lookup("docref")[:6], "t AS (SELECT input_id, tid FROM scores WHERE score >= 2), g AS (SELECT DISTINCT p.input_id, unnest(tids) AS tid FROM probes p JOIN idx i ON i.gram = p.gram AND i.coord = p.coord AND i.col = p.col WHERE p.coord = 0)",
  "SELECT (SELECT count(*) FROM (SELECT * FROM t INTERSECT SELECT * FROM g)) AS in_both, (SELECT count(*) FROM (SELECT * FROM t EXCEPT SELECT * FROM g)) AS score_only, (SELECT count(*) FROM (SELECT * FROM g EXCEPT SELECT * FROM t)) AS token_only"))
def setops_candidates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Candidates by score against those that share a whole token."""
    ref = C.docref(spark, sf_dir)
    store = L.Store.build(ref, SPEC)
    p = L.probes(store.inputs(C.inputs_of(ref, "D2")), SPEC)
    t = written(L.candidate_scores(p, store.index, SPEC).filter("score >= 2").select("input_id", "tid"), "by-score")
    g = written(L.hits(p.filter("coord = 0"), store.index).select("input_id", "tid").distinct(), "by-token")
    n = lambda df, name: df.agg(F.count(F.lit(1)).alias(name))
    return n(t.intersect(g), "in_both").join(n(t.exceptAll(g), "score_only")).join(n(g.exceptAll(t), "token_only"))


@register("token_stats", O.query(O.base("docref"), "SELECT col, count(*) AS n, round(min(weight), 6) AS low, round(max(weight), 6) AS high, count(*) FILTER (freq = 1) AS singletons FROM vocab GROUP BY col HAVING count(*) > 1"))
def token_stats(spark: SparkSession, sf_dir: str) -> DataFrame:
    from refmatch.operators.weights import TokenWeights

    v = TokenWeights.build(C.docref(spark, sf_dir), SPEC).vocab
    return v.groupBy("col").agg(F.count(F.lit(1)).alias("n"), F.min("weight").alias("low"), F.max("weight").alias("high"), F.sum((F.col("freq") == 1).cast("long")).alias("singletons")).filter("n > 1")


# --- joins in time ------------------------------------------------------------------------------


@register("interval_orders", """SELECT a.o_custkey AS custkey, a.o_orderkey AS first_order, b.o_orderkey AS next_order FROM orders a JOIN orders b ON a.o_custkey = b.o_custkey
  AND b.o_orderdate > a.o_orderdate AND b.o_orderdate <= a.o_orderdate + INTERVAL 7 DAY""")  # fmt: skip
def interval_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders of a customer within a week after another: joined by customer and week, not by all pairs of a customer."""
    o = R.table(spark, sf_dir, "orders").select("o_custkey", "o_orderkey", "o_orderdate")
    week = F.floor(F.unix_timestamp("o_orderdate") / (7 * 86400))
    a = o.select("o_custkey", F.col("o_orderkey").alias("first_order"), F.col("o_orderdate").alias("t0"), F.explode(F.array(week, week + 1)).alias("week"))
    b = o.select(F.col("o_custkey").alias("custkey"), F.col("o_orderkey").alias("next_order"), F.col("o_orderdate").alias("t1"), week.alias("week1"))
    near = (F.col("o_custkey") == F.col("custkey")) & (F.col("week") == F.col("week1")) & (F.col("t1") > F.col("t0")) & (F.col("t1") <= F.col("t0") + F.expr("INTERVAL 7 DAYS"))
    return a.join(b, near).select("custkey", "first_order", "next_order")


@register("asof_event", """SELECT o_orderkey AS order_id, max_by(event_id, (ts, event_id)) FILTER (event_id IS NOT NULL) AS event_id FROM orders LEFT JOIN events ON user_id = o_custkey AND ts <= o_orderdate GROUP BY o_orderkey""")
def asof_event(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Latest event of the customer before each order: both in one stream by time, the last event carried on."""
    o = R.table(spark, sf_dir, "orders").select(F.col("o_custkey").alias("who"), F.col("o_orderdate").alias("at"), F.col("o_orderkey").alias("order_id"), F.lit(None).cast("long").alias("e"), F.lit(1).alias("kind"))
    e = R.table(spark, sf_dir, "events").select(F.col("user_id").alias("who"), F.col("ts").alias("at"), F.lit(None).cast("long").alias("order_id"), F.col("event_id").alias("e"), F.lit(0).alias("kind"))
    order = Window.partitionBy("who").orderBy("at", "kind", "e").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return o.unionByName(e).withColumn("event_id", F.last("e", ignorenulls=True).over(order)).filter("kind = 1").select("order_id", "event_id")


# --- other tables ----------------------------------------------------------------------------------


@register("json_props", "SELECT event_type, count(*) AS n, sum((props->>'$.k')::BIGINT)::BIGINT AS total FROM events GROUP BY event_type")
def json_props(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = R.table(spark, sf_dir, "events")
    return e.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.sum(F.get_json_object("props", "$.k").cast("long")).alias("total"))


@register("page_titles", """SELECT page_id AS tid, regexp_extract(html, '<title>([^<]*)</title>', 1) AS a1, regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS a2, regexp_extract(url, '^[a-z]+://[^/]+([^?#]*)', 1) AS a3 FROM pages""")
def page_titles(spark: SparkSession, sf_dir: str) -> DataFrame:
    return R.pageref(spark, sf_dir)


@register("page_lookup")
def page_lookup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Non-ASCII titles looked up after errors."""
    ref, spec = R.pageref(spark, sf_dir), SPEC.but(columns=("a1", "a2", "a3"))
    inputs = C.inputs_of(ref, "D2", spec=spec)
    return L.score_lookup(inputs, L.Store.build(ref, spec))


@register("supp_scan", O.query(O.REL["suppref"], O.tokens("suppref", "rt", cols=3), O.vocab("suppref"), O.dirty("suppref", "D2", O.half("suppref"), cols=3), O.prepared(3), "pairs AS (SELECT input_id, tid FROM inputs, suppref)", O.costs("pairs", 3), O.top(2), C._MATCHES))
def supp_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    ref, spec = R.suppref(spark, sf_dir), R.SUPP_SPEC.but(k=2)
    return L.scan_lookup(C.inputs_of(ref, "D2", spec=spec), L.Store.build(ref, spec, index=False))


@register("near_passages")
def near_passages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Word windows of all documents looked up among those of all benchmark items: similarity in tenths."""
    return passage_tenths(R.table(spark, sf_dir, "documents"), R.passref(spark, sf_dir))


def passage_tenths(docs: DataFrame, ref: DataFrame) -> DataFrame:
    spec = R.PASS_SPEC.but(c=0.3, adjust="none")  # candidates share three tenths of the weight
    inputs = written(R.windows(docs, "input_id"), "windows")
    m = L.score_lookup(inputs, L.Store.build(ref, spec))
    return m.groupBy((F.floor(F.col("similarity") * 10) / 10).alias("tenth")).agg(F.count(F.lit(1)).alias("n"))


@register("lookup_auto", O.query(*O.score_lookup("docref")[:6], "kept AS (SELECT s.* FROM scores s JOIN wu ON wu.input_id = s.input_id WHERE score >= w_u * 2 * (0.8 - 0.75) - 1e-9)", O.costs("kept"), O.top(1, 0.8), C._MATCHES))
def lookup_auto(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The planner's choice at a floor of 0.8: the plain scored lookup."""
    ref, spec = C.docref(spark, sf_dir), SPEC.but(c=0.8)
    return lookup(C.inputs_of(ref, "D2"), L.Store.build(ref, spec))


@register("format_round_trips", O.query(O.REL["suppref"], "SELECT f AS format, count(*) AS n, min(a1) AS first, max(tid) AS last FROM suppref, (SELECT unnest(['parquet', 'orc', 'json', 'csv']) AS f) GROUP BY f"))
def format_round_trips(spark: SparkSession, sf_dir: str) -> DataFrame:
    ref, out = R.suppref(spark, sf_dir), None
    for kind in R.FORMATS:
        path = f"{work_folder(spark)}/format-{kind}-{uuid.uuid4().hex[:8]}"
        part = R.round_trip(ref, kind, path).agg(F.count(F.lit(1)).alias("n"), F.min("a1").alias("first"), F.max("tid").alias("last")).select(F.lit(kind).alias("format"), "n", "first", "last")
        out = part if out is None else out.unionByName(part)
    return out


def _index_named(name: str, changes: dict) -> str:
    sql = O.index(**changes)
    for t in ("rsig", "post", "idx"):
        sql = sql.replace(f"{t} ", f"{t}_{name} ")
    return sql


@register("build_cost", O.query(O.base("docref"), *(_index_named(n, c) for n, c in STRATEGIES), " UNION ALL ".join(f"SELECT '{n}' AS strategy, count(*) AS entries, sum(freq)::BIGINT AS n_postings, sum((tids IS NULL)::BIGINT)::BIGINT AS stop_grams FROM idx_{n}" for n, _ in STRATEGIES)))
def build_cost(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Entries, postings and stop grams of each strategy's index."""
    ref, out = C.docref(spark, sf_dir), None
    for name, changes in STRATEGIES:
        part = GramIndex.build(ref, SPEC.but(**changes)).rows.agg(F.count(F.lit(1)).alias("entries"), F.sum("freq").alias("n_postings"), F.sum(F.col("tids").isNull().cast("long")).alias("stop_grams")).select(F.lit(name).alias("strategy"), "entries", "n_postings", "stop_grams")
        out = part if out is None else out.unionByName(part)
    return out


_RECALL = " UNION ALL ".join(f"SELECT '{name}' AS method, count(*) AS n, round(avg(coalesce(m.tid = b.tid, false)::INT), 6) AS same_set, round(avg(coalesce(abs(m.similarity - b.similarity) < 1e-6, false)::INT), 6) AS same_value FROM best b LEFT JOIN {t} m ON m.input_id = b.input_id AND m.rnk = b.rnk" for name, t in (("score", "matches"), ("early_stop", "answers")))


@register("recall_against_scan", O.query(*C._SCAN, O.costs("pairs"), O.top().replace("matches AS", "best AS"), O.index(), O.probes(), O.SCORES, "scored AS (SELECT s.* FROM sims s JOIN scores c ON c.input_id = s.input_id AND c.tid = s.tid)", O.top(sims="scored"), O.early_stop(O.DOUBLING), _RECALL))
def recall_against_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How often the scored and the early stopping lookup give the scan's answer."""
    ref = C.docref(spark, sf_dir)
    inputs, store = C.inputs_of(ref, "S0", C.FEW_INPUTS), L.Store.build(ref, SPEC).saved()
    best, out = written(L.scan_lookup(inputs, store), "best"), None
    for name, m in (("score", L.score_lookup(inputs, store)), ("early_stop", L.early_stop_lookup(inputs, store))):
        part = E.recall(m, best).select(F.lit(name).alias("method"), "n", "same_set", "same_value")
        out = part if out is None else out.unionByName(part)
    return out


def _recall_at(c: float) -> None:
    lost = "SELECT count(*) AS n, round(avg(coalesce(m.tid = b.tid, false)::INT), 6) AS same_set, round(avg(coalesce(abs(m.similarity - b.similarity) < 1e-6, false)::INT), 6) AS same_value FROM best b LEFT JOIN matches m ON m.input_id = b.input_id AND m.rnk = b.rnk"
    kept = f"kept AS (SELECT x.* FROM sims x JOIN scores s ON s.input_id = x.input_id AND s.tid = x.tid JOIN wu ON wu.input_id = s.input_id WHERE score >= w_u * greatest(0, 2 * ({c} - 0.75)) - 1e-9)"

    @register(f"recall_c{round(c * 100)}", O.query(*C._SCAN, O.costs("pairs"), O.top(1, c).replace("matches AS", "best AS"), O.index(), O.probes(), O.SCORES, kept, O.top(1, c, "kept"), lost))
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        """How many of the scan's matches of similarity c or more the scored lookup finds under the adjusted floor."""
        ref, spec = C.docref(spark, sf_dir), SPEC.but(c=c)
        inputs, store = C.inputs_of(ref, "S0", C.FEW_INPUTS), L.Store.build(ref, spec).saved()
        return E.recall(L.score_lookup(inputs, store), L.scan_lookup(inputs, store))


for _c in (0.5, 0.75, 0.8):
    _recall_at(_c)


def _hits_at(spark: SparkSession, sf_dir: str, k: int) -> DataFrame:
    ref, spec = C.docref(spark, sf_dir), SPEC.but(k=k)
    inputs = C.inputs_of(ref, "D2")
    m = L.score_lookup(inputs, L.Store.build(ref, spec)).join(inputs.select(F.col("input_id").alias("__i"), "seed_tid"), F.col("input_id") == F.col("__i"))
    return m.groupBy("input_id").agg(F.max((F.col("tid") == F.col("seed_tid")).cast("int")).alias("hit")).agg(F.sum("hit").alias("hits"))


for _k in (1, 3, 5):
    register(f"hits_at_{_k}", O.query(*O.score_lookup("docref", k=_k), "SELECT sum(h)::BIGINT AS hits FROM (SELECT m.input_id, max((m.tid = i.seed_tid)::INT) AS h FROM matches m JOIN inputs i ON i.input_id = m.input_id GROUP BY m.input_id)"))(lambda spark, sf_dir, k=_k: _hits_at(spark, sf_dir, k))


# --- feed of dirty records -------------------------------------------------------------------------


def dirty_feed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders that bring a dirty copy of their customer: input_id is the order, ts its date."""
    ref = R.custref(spark, sf_dir)
    dirty = D.inject_errors(ref, D.PROFILES["D3"], R.CUST_SPEC).drop("kinds")
    o = R.table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("order_id"), "o_custkey", F.col("o_orderdate").alias("ts"))
    return o.join(dirty, F.col("o_custkey") == F.col("input_id")).select(F.col("order_id").alias("input_id"), "a1", "a2", "a3", "a4", F.col("o_custkey").alias("user_id"), "ts")


_FEED = [O.REL["custref"], O.dirty("custref", "D3", "(SELECT count(*) FROM custref)"), "feed AS (SELECT o_orderkey AS order_id, i.*, o_orderdate AS ts FROM orders JOIN inputs i ON i.input_id = o_custkey)"]
_EXACT = " AND ".join(f"f.a{i} IS NOT DISTINCT FROM r.a{i}" for i in range(1, 5))


@register("feed_exact_daily", O.query(*_FEED, f"SELECT year(ts)::BIGINT AS y, month(ts)::BIGINT AS m, count(*) AS n, sum(EXISTS (SELECT 1 FROM custref r WHERE {_EXACT})::BIGINT)::BIGINT AS valid FROM feed f GROUP BY 1, 2"))
def feed_exact_daily(spark: SparkSession, sf_dir: str) -> DataFrame:
    f = dirty_feed(spark, sf_dir)
    valid = L.exact_lookup(f, R.custref(spark, sf_dir), R.CUST_SPEC).select(F.col("input_id").alias("__v"))
    return f.join(valid, F.col("input_id") == F.col("__v"), "left").groupBy(F.year("ts").alias("y"), F.month("ts").alias("m")).agg(F.count(F.lit(1)).alias("n"), F.count("__v").alias("valid"))


#: No token is a stop gram and the floor allows for what grams miss, so a route does not hang on the relation's size or a misspelt name's grams.
_FEED_SPEC = R.CUST_SPEC.but(c=0.5, stop_gram=None)
_FEED_ROUTES = [*_FEED, O.tokens("custref", "rt"), O.vocab("custref"), O.prepared(), O.index(None), O.probes(), O.SCORES,
    O.costs("scores"), O.top(1, 0.5), C._ROUTES.replace("docref", "custref"),
    "routed AS (SELECT f.*, route FROM feed f JOIN routes r ON r.input_id = f.input_id)"]


def _routed(spark: SparkSession, sf_dir: str) -> DataFrame:
    f, ref = written(dirty_feed(spark, sf_dir), "feed"), R.custref(spark, sf_dir)
    routes = L.clean_repeats(f, L.Store.build(ref, _FEED_SPEC), 0.75).select(F.col("input_id").alias("__in"), "route")
    return f.join(routes, F.col("input_id") == F.col("__in"))


@register("feed_routes_daily", O.query(*_FEED_ROUTES, "SELECT year(ts)::BIGINT AS y, month(ts)::BIGINT AS m, day(ts)::BIGINT AS d, route, count(*) AS n FROM routed GROUP BY ALL"))
def feed_routes_daily(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Records of each day by route."""
    return _routed(spark, sf_dir).groupBy(F.year("ts").alias("y"), F.month("ts").alias("m"), F.dayofmonth("ts").alias("d"), "route").agg(F.count(F.lit(1)).alias("n"))


@register("rollup_routes", O.query(*_FEED_ROUTES, "SELECT year(ts)::BIGINT AS y, route, count(*) AS n, count(DISTINCT input_id) AS users FROM routed GROUP BY ROLLUP (y, route)"))
def rollup_routes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Records and users by year and route, with subtotals."""
    return _routed(spark, sf_dir).rollup(F.year("ts").alias("y"), "route").agg(F.count(F.lit(1)).alias("n"), F.countDistinct("user_id").alias("users"))


@register("feed_sessions", O.query(*_FEED, "b AS (SELECT o_custkey, ts, coalesce(ts > lag(ts) OVER w + INTERVAL 30 DAY, true)::INT AS fresh FROM (SELECT input_id AS o_custkey, ts FROM feed) WINDOW w AS (PARTITION BY o_custkey ORDER BY ts))",
  "s AS (SELECT *, sum(fresh) OVER (PARTITION BY o_custkey ORDER BY ts ROWS UNBOUNDED PRECEDING) AS no FROM b)", "SELECT o_custkey AS user_id, min(ts) AS start, count(*) AS n FROM s GROUP BY o_custkey, no"))
def feed_sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Runs of a user's records with no gap above 30 days."""
    s = dirty_feed(spark, sf_dir).groupBy("user_id", F.session_window("ts", "30 days").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return s.select("user_id", F.col("w.start").alias("start"), "n")


@register("stream_routes", O.query(*_FEED_ROUTES, "SELECT route, count(*) AS n, count(DISTINCT order_id) AS records FROM routed GROUP BY route"))
def stream_routes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The feed cleaned by a stream over files, batch by batch: the routes are those of one batch."""
    store, out = L.Store.build(R.custref(spark, sf_dir), _FEED_SPEC).saved(), f"{work_folder(spark)}/routes-{uuid.uuid4().hex[:8]}"
    S.route_stream(_stream(spark, sf_dir), store, out, f"{out}-state").awaitTermination()
    return spark.read.parquet(out).groupBy("route").agg(F.count(F.lit(1)).alias("n"), F.countDistinct("input_id").alias("records"))


def _stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = f"{work_folder(spark)}/feed-{uuid.uuid4().hex[:8]}"
    dirty_feed(spark, sf_dir).repartition(8, F.date_trunc("month", "ts")).write.parquet(path)
    return S.read_feed(spark, path)


@register("stream_weeks", O.query(*_FEED, "SELECT time_bucket(INTERVAL 7 DAY, ts, TIMESTAMP '1970-01-01') AS start, count(*) AS n FROM feed GROUP BY 1"))
def stream_weeks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Records by week of event time, counted by a stream over files and given whole."""
    counts = _stream(spark, sf_dir).groupBy(F.window("ts", "7 days").alias("w")).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "n")
    return S.run_to_table(counts, f"{work_folder(spark)}/weeks-{uuid.uuid4().hex[:8]}", "complete")


@register("stream_unrepeated", O.query(*_FEED, "SELECT count(*) AS n, count(DISTINCT order_id) AS orders FROM feed"))
def stream_unrepeated(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The feed with a third of it sent twice: the stream gives each record once."""
    path = f"{work_folder(spark)}/feed-{uuid.uuid4().hex[:8]}"
    f = dirty_feed(spark, sf_dir)
    f.unionByName(f.filter("input_id % 3 = 0")).repartition(4).write.parquet(path)
    out = S.run_to_table(S.unrepeated(S.read_feed(spark, path, 1000)).select("input_id"), f"{work_folder(spark)}/once-{uuid.uuid4().hex[:8]}")
    return out.agg(F.count(F.lit(1)).alias("n"), F.countDistinct("input_id").alias("orders"))
