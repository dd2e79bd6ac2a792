"""All queries of the library, each with its DuckDB counterpart where SQL can express it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from refmatch import oracles as O
from refmatch.functions import similarity as S
from refmatch.functions import text as X
from refmatch.operators import dirty as D
from refmatch.operators import evaluate as E
from refmatch.operators import lookup as L
from refmatch.operators import weights as W
from refmatch.operators.gram_index import GramIndex, postings, signatures
from refmatch.operators.replay import replay_lookup
from refmatch.sources import relations as R
from refmatch.spec import STRATEGIES, MatchSpec, signature_size
from refmatch.storage import spread, written

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
SPEC = R.DOC_SPEC


def _written(make: Callable, name: str) -> Callable[[SparkSession, str], DataFrame]:
    """The relation as a table: a query derives it once, however many of its steps read it."""

    def read(spark: SparkSession, sf_dir: str) -> DataFrame:
        df = make(spark, sf_dir)
        return written(df.repartition(spread(df), "tid"), name)

    return read


docref = _written(R.docref, "docref")
RELATIONS = {"docref": (docref, R.DOC_SPEC), "custref": (_written(R.custref, "custref"), R.CUST_SPEC), "partref": (_written(R.partref, "partref"), R.DOC_SPEC), "orgref": (_written(R.orgref, "orgref"), R.DOC_SPEC)}
#: Inputs of the runs over strategies, and of the comparison of similarities.
MOST_INPUTS, FEW_INPUTS = 1655, 100


def plain(df: DataFrame) -> DataFrame:
    """Whole numbers as long, doubles to six places: the same in every engine."""
    out = []
    for f in df.schema:
        c = F.col(f.name)
        if isinstance(f.dataType, T.IntegerType):
            c = c.cast("long")
        elif isinstance(f.dataType, T.DoubleType):
            c = F.round(c, 6)
        out.append(c.alias(f.name))
    return df.select(*out)


def register(name: str, sql: str | None = None) -> Callable:
    def add(fn: Callable[[SparkSession, str], DataFrame]) -> Callable:
        QUERIES[name] = lambda spark, sf_dir: plain(fn(spark, sf_dir))
        if sql:
            ORACLES[name] = sql
        return fn

    return add


def inputs_of(ref: DataFrame, profile: str, n: int | None = None, spec: MatchSpec = SPEC, **options: object) -> DataFrame:
    n = n or min(MOST_INPUTS, ref.count() // 2)
    seeds = D.sample_seeds(ref, n)
    return written(D.inject_errors(seeds.repartition(spread(seeds), "tid"), D.PROFILES[profile], spec, **options), "inputs")


def _pairs(spark: SparkSession, sf_dir: str, rel: str = "docref", spec: MatchSpec | None = None) -> tuple[DataFrame, MatchSpec]:
    """Dirty inputs (D2) against the tuples that they were made from: input_id, tid, u, v, w_u."""
    ref = RELATIONS[rel][0](spark, sf_dir)
    spec = spec or RELATIONS[rel][1]
    store = L.Store.build(ref, spec, index=False)
    u = store.inputs(inputs_of(ref, "D2", spec=spec))
    v = store.tuples.select(F.col("id").alias("tid"), F.col("tokens").alias("v"))
    return u.join(v, F.col("input_id") == F.col("tid")), spec


PAIRS = "pairs AS (SELECT input_id, seed_tid AS tid FROM inputs)"


def _pair_sql(rel: str = "docref") -> list[str]:
    return [O.base(rel), O.dirty(rel, "D2", O.half(rel)), O.prepared(), PAIRS]


# --- tokens and weights ------------------------------------------------------------


@register("tokens", O.query(O.REL["docref"], O.tokens("docref", "rt"), "SELECT id, col, pos, token FROM rt"))
def tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    return X.token_table(docref(spark, sf_dir), SPEC)


@register("token_freq", O.query(O.base("docref"), "SELECT col, token, freq FROM vocab"))
def token_freq(spark: SparkSession, sf_dir: str) -> DataFrame:
    return W.token_frequencies(X.token_table(docref(spark, sf_dir), SPEC))


@register("idf_weights", O.query(O.base("docref"), "SELECT col, token, freq, round(weight, 6) AS weight FROM vocab"))
def idf_weights(spark: SparkSession, sf_dir: str) -> DataFrame:
    return W.TokenWeights.build(docref(spark, sf_dir), SPEC).vocab


@register("length_weights", O.query(O.base("docref", weight="length"), "SELECT col, token, freq, weight FROM vocab"))
def length_weights(spark: SparkSession, sf_dir: str) -> DataFrame:
    return W.TokenWeights.build(docref(spark, sf_dir), SPEC.but(weights="length")).vocab


@register("column_defaults", O.query(O.base("docref"), "SELECT col, n_distinct, round(mean_weight, 6) AS mean_weight FROM defaults"))
def column_defaults(spark: SparkSession, sf_dir: str) -> DataFrame:
    return W.TokenWeights.build(docref(spark, sf_dir), SPEC).defaults


@register("column_defaults_occurrence", O.query(O.base("docref"), "SELECT col, count(*) AS n_distinct, round(sum(weight * freq) / sum(freq), 6) AS mean_weight FROM vocab GROUP BY col"))
def column_defaults_occurrence(spark: SparkSession, sf_dir: str) -> DataFrame:
    return W.TokenWeights.build(docref(spark, sf_dir), SPEC.but(unknown="mean_occurrence")).defaults


@register("unseen_weight", O.query(*_pair_sql(), "SELECT DISTINCT col, token, round(w, 6) AS w FROM iw WHERE NOT EXISTS (SELECT 1 FROM vocab v WHERE v.col = iw.col AND v.token = iw.token)"))
def unseen_weight(spark: SparkSession, sf_dir: str) -> DataFrame:
    ref = docref(spark, sf_dir)
    weights = W.TokenWeights.build(ref, SPEC)
    rows = weights.attach(X.token_table(inputs_of(ref, "D2"), SPEC, "input_id"))
    return rows.join(weights.vocab.select("col", "token"), ["col", "token"], "left_anti").select("col", "token", "w").distinct()


COLUMN_WEIGHTS = (0.4, 0.1, 0.1, 0.4)


@register("column_weighted", O.query(O.base("docref", column_weights=COLUMN_WEIGHTS), "SELECT col, token, freq, round(weight, 6) AS weight FROM vocab"))
def column_weighted(spark: SparkSession, sf_dir: str) -> DataFrame:
    return W.TokenWeights.build(docref(spark, sf_dir), SPEC.but(column_weights=COLUMN_WEIGHTS)).vocab


@register("tuple_weight", O.query(*_pair_sql(), "SELECT input_id, round(w_u, 6) AS w_u FROM wu"))
def tuple_weight(spark: SparkSession, sf_dir: str) -> DataFrame:
    ref = docref(spark, sf_dir)
    return L.Store.build(ref, SPEC, index=False).inputs(inputs_of(ref, "D2")).select("input_id", "w_u")


@register("cache_digest", O.query(O.base("docref"), "SELECT col, md5(col || ':' || token) AS token, freq, round(weight, 6) AS weight FROM vocab"))
def cache_digest(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = W.TokenWeights.build(docref(spark, sf_dir), SPEC, "digest").vocab
    return v.select("col", F.lower(F.hex("token")).alias("token"), "freq", "weight")


@register(
    "cache_bounded",
    O.query(
        O.base("docref"),
        """b AS (SELECT col, (('0x' || substr(md5(col || ':' || token), 1, 8))::BIGINT % 64)::VARCHAR AS token, least(sum(freq), (SELECT count(*) FROM docref))::BIGINT AS freq FROM vocab GROUP BY 1, 2)""",
        "SELECT col, token, freq, round(ln((SELECT count(*) FROM docref) / freq), 6) AS weight FROM b",
    ),
)
def cache_bounded(spark: SparkSession, sf_dir: str) -> DataFrame:
    return W.TokenWeights.build(docref(spark, sf_dir), SPEC, "bounded", 64).vocab


@register("cache_footprint", O.query(O.base("docref"), "n AS (SELECT count(*) AS n FROM vocab)", "SELECT 'exact' AS mode, n AS entries, n * 50 AS bytes FROM n UNION ALL SELECT 'digest', n, n * 24 FROM n UNION ALL SELECT 'bounded', least(n, 64), least(n, 64) * 8 FROM n"))
def cache_footprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    return W.cache_footprint(W.TokenWeights.build(docref(spark, sf_dir), SPEC).vocab, 64)


# --- similarity ----------------------------------------------------------------------


@register("norm_edit_pairs", O.query(*_pair_sql(), "SELECT DISTINCT i.token AS a, r.token AS b, round(levenshtein(i.token, r.token) / greatest(length(i.token), length(r.token))::DOUBLE, 6) AS distance FROM pairs p JOIN it i ON i.id = p.input_id JOIN rt r ON r.id = p.tid AND r.col = i.col"))
def norm_edit_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    p, _ = _pairs(spark, sf_dir)
    both = p.select(F.explode("u").alias("x"), "v").select("x", F.explode("v").alias("y")).filter("x.col = y.col")
    return both.select(F.col("x.token").alias("a"), F.col("y.token").alias("b")).distinct().select("a", "b", S.norm_edit(F.col("a"), F.col("b")).alias("distance"))


def _similarity_query(name: str, rel: str, **changes: object) -> None:
    @register(name, O.query(*_pair_sql(rel), O.costs("pairs", transposition=changes.get("transposition"), c_ins=changes.get("c_ins", 0.5)), "SELECT input_id, tid, round(cost, 6) AS cost, round(similarity, 6) AS similarity FROM sims"))
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        p, spec = _pairs(spark, sf_dir, rel, RELATIONS[rel][1].but(**changes))
        return S.with_similarity(p, spec).select("input_id", "tid", "cost", "similarity")


_similarity_query("transform_similarity_pairs", "docref")
_similarity_query("transform_similarity_org", "orgref")
_similarity_query("transposition_pairs", "docref", transposition="avg")
_similarity_query("transposition_min_part", "partref", transposition="min")
_similarity_query("free_insertion_pairs", "docref", c_ins=0.0)
_similarity_query("full_insertion_pairs", "docref", c_ins=1.0)


def _edit_query(name: str, value: str, fn: Callable) -> None:
    @register(name, O.query(*_pair_sql(), f"SELECT p.input_id, p.tid, round({value}, 6) AS similarity FROM pairs p JOIN inputs i ON i.input_id = p.input_id JOIN docref r ON r.tid = p.tid"))
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        ref = docref(spark, sf_dir)
        a = inputs_of(ref, "D2").select("input_id", *(F.col(c).alias(f"__{c}") for c in SPEC.columns))
        both = a.join(ref, F.col("input_id") == F.col("tid"))
        return both.select("input_id", "tid", fn([F.col(f"__{c}") for c in SPEC.columns], [F.col(c) for c in SPEC.columns]).alias("similarity"))


_all = lambda r: f"lower(concat_ws(' ', {', '.join(f'{r}.a{i}' for i in range(1, 5))}))"
_edit_query("edit_string", f"1 - levenshtein({_all('i')}, {_all('r')}) / greatest(length({_all('i')}), length({_all('r')}))::DOUBLE", S.edit_string)
_ops = " + ".join(f"levenshtein(lower(coalesce(i.a{i}, '')), lower(coalesce(r.a{i}, '')))" for i in range(1, 5))
_len = lambda r: "(" + " + ".join(f"length(coalesce({r}.a{i}, ''))" for i in range(1, 5)) + ")"
_edit_query("edit_columns", f"1 - ({_ops}) / greatest({_len('i')}, {_len('r')})::DOUBLE", S.edit_columns)


@register(
    "edit_tokens",
    O.query(
        *_pair_sql(),
        """ia AS (SELECT id, list(token ORDER BY col, pos) AS a FROM it GROUP BY id), ra AS (SELECT id, list(token ORDER BY col, pos) AS b FROM rt GROUP BY id),
        z AS (SELECT input_id, tid, a, b, list_sum(list_transform(range(1, greatest(len(a), len(b)) + 1), lambda i: levenshtein(coalesce(a[i], ''), coalesce(b[i], '')))) AS ops,
          greatest(list_sum(list_transform(a, lambda x: length(x))), list_sum(list_transform(b, lambda x: length(x)))) AS n FROM pairs JOIN ia ON ia.id = input_id JOIN ra ON ra.id = tid)""",
        "SELECT input_id, tid, round(greatest(0, 1 - ops / n::DOUBLE), 6) AS similarity FROM z",
    ),
)
def edit_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    p, _ = _pairs(spark, sf_dir)
    return p.select("input_id", "tid", S.edit_tokens(F.col("u"), F.col("v")).alias("similarity"))


@register("explain_matches")
def explain_matches(spark: SparkSession, sf_dir: str) -> DataFrame:
    from refmatch.functions.explain import explain_match

    p, spec = _pairs(spark, sf_dir)
    return explain_match(p, spec)


def _explained_query(name: str, rel: str, **changes: object) -> None:
    @register(name, O.query(*_pair_sql(rel), O.costs("pairs", transposition=changes.get("transposition")), "SELECT input_id, tid, round(cost, 6) AS cost FROM sims WHERE EXISTS (SELECT 1 FROM iw WHERE id = input_id) OR EXISTS (SELECT 1 FROM rw WHERE id = tid)"))
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        """The steps of each edit script add up to the cost of the transformation."""
        from refmatch.functions.explain import explain_match

        p, spec = _pairs(spark, sf_dir, rel, RELATIONS[rel][1].but(**changes))
        return explain_match(p, spec).groupBy("input_id", "tid").agg(F.sum("cost").alias("cost"))


_explained_query("explain_costs", "docref")
_explained_query("explain_costs_swaps", "partref", transposition="avg")


# --- grams, signatures, bounds -----------------------------------------------------------


@register("qgrams", O.query(O.base("docref"), "SELECT DISTINCT token, unnest(CASE WHEN length(token) <= 4 THEN [token] ELSE list_transform(range(1, length(token) - 2), lambda i: substr(token, i, 4)) END) AS gram FROM vocab"))
def qgrams(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = X.token_table(docref(spark, sf_dir), SPEC).select("token").distinct()
    return t.select("token", F.explode(X.grams(F.col("token"), SPEC.q)).alias("gram"))


_GRAMS = lambda t: f"CASE WHEN length({t}) <= 4 THEN [{t}] ELSE list_distinct(list_transform(range(1, length({t}) - 2), lambda i: substr({t}, i, 4))) END"
_TOKEN_PAIRS = "tp AS (SELECT DISTINCT i.token AS a, r.token AS b FROM pairs p JOIN it i ON i.id = p.input_id JOIN rt r ON r.id = p.tid AND r.col = i.col)"


def _token_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    p, _ = _pairs(spark, sf_dir)
    both = p.select(F.explode("u").alias("x"), "v").select("x", F.explode("v").alias("y")).filter("x.col = y.col")
    return both.select(F.col("x.token").alias("a"), F.col("y.token").alias("b")).distinct()


@register("jaccard_pairs", O.query(*_pair_sql(), _TOKEN_PAIRS, f"g AS (SELECT a, b, {_GRAMS('a')} AS x, {_GRAMS('b')} AS y FROM tp)", "SELECT a, b, round(len(list_intersect(x, y)) / len(list_distinct(x || y))::DOUBLE, 6) AS jaccard FROM g"))
def jaccard_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _token_pairs(spark, sf_dir).select("a", "b", X.jaccard(X.grams(F.col("a"), 4), X.grams(F.col("b"), 4)).alias("jaccard"))


def _signature_query(name: str, **changes: object) -> None:
    sig = {"h": changes.get("h", 2), "with_token": changes.get("with_token", True)}

    @register(name, O.query(O.base("docref"), O.signed("rt", "rsig", **sig), "SELECT col, token, coord, gram, round(share, 6) AS share FROM rsig"))
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        spec = SPEC.but(**changes)
        return signatures(X.token_table(docref(spark, sf_dir), spec), spec)


_signature_query("signatures", with_token=False)
_signature_query("signatures_token")
_signature_query("signatures_token_only", h=0)

_AGREE = """sg AS (SELECT col, token, list(gram ORDER BY coord) AS s FROM asig WHERE coord > 0 GROUP BY col, token),
ag AS (SELECT p.input_id, i.col, i.pos, i.w, i.token AS a, r.token AS b, list_sum(list_transform(range(1, len(x.s) + 1), lambda k: CASE WHEN x.s[k] = y.s[k] THEN 1 ELSE 0 END)) / len(x.s)::DOUBLE AS agree
  FROM pairs p JOIN iw i ON i.id = p.input_id LEFT JOIN rt r ON r.id = p.tid AND r.col = i.col LEFT JOIN sg x ON x.col = i.col AND x.token = i.token LEFT JOIN sg y ON y.col = r.col AND y.token = r.token)"""
_ALL_SIG = "bt AS (SELECT * FROM it UNION ALL SELECT * FROM rt), " + O.signed("bt", "asig", with_token=False)


@register("signature_agreement", O.query(*_pair_sql(), _ALL_SIG, _AGREE, "SELECT DISTINCT a, b, round(agree, 6) AS agreement FROM ag WHERE b IS NOT NULL"))
def signature_agreement(spark: SparkSession, sf_dir: str) -> DataFrame:
    spec = SPEC.but(with_token=False)
    return _token_pairs(spark, sf_dir).select("a", "b", X.agreement(X.signature(F.col("a"), spec), X.signature(F.col("b"), spec)).alias("agreement"))


def _bound_query(name: str, term: str, fn: Callable) -> None:
    best = f"SELECT input_id, sum(w * coalesce(f, 0)) AS s FROM (SELECT input_id, col, pos, any_value(w) AS w, max(CASE WHEN b IS NOT NULL THEN {term} END) AS f FROM ag GROUP BY input_id, col, pos) GROUP BY input_id"

    @register(name, O.query(*_pair_sql(), _ALL_SIG, _AGREE, f"best AS ({best})", "SELECT b.input_id, round(CASE WHEN w_u > 0 THEN s / w_u ELSE 0 END, 6) AS bound FROM best b JOIN wu ON wu.input_id = b.input_id"))
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        p, spec = _pairs(spark, sf_dir, spec=SPEC.but(with_token=False))
        return p.filter(F.size("u") > 0).select("input_id", fn(F.col("u"), F.col("v"), F.col("w_u"), spec).alias("bound"))


_bound_query("gram_bound_pairs", "least(1, 0.5 * agree + 0.75)", S.gram_bound)
_bound_query("gram_bound_uncapped", "0.5 * agree + 0.75", lambda u, v, w, s: S.gram_bound(u, v, w, s, capped=False))
_bound_query("gram_token_bound_pairs", "0.5 * (0.5 * agree + CASE WHEN a = b THEN 0.5 ELSE 0 END) + 0.75", S.gram_token_bound)
_bound_query("token_edit_bound_pairs", "1 - levenshtein(a, b) / greatest(length(a), length(b))::DOUBLE", S.token_edit_bound)
_bound_query("gram_jaccard_bound_pairs", f"0.5 * len(list_intersect({_GRAMS('a')}, {_GRAMS('b')})) / len(list_distinct(({_GRAMS('a')}) || ({_GRAMS('b')})))::DOUBLE + 0.75", S.gram_jaccard_bound)


@register("lemma_overlap", O.query(*_pair_sql(), _TOKEN_PAIRS, f"g AS (SELECT a, b, {_GRAMS('a')} AS x, {_GRAMS('b')} AS y, greatest(length(a), length(b)) AS m FROM tp WHERE levenshtein(a, b) = 1 AND length(a) > 4 AND length(b) > 4)",
    "j AS (SELECT *, 1 - 1.0 / m AS l, len(list_intersect(x, y)) / len(list_distinct(x || y))::DOUBLE AS jac FROM g)",
    "SELECT count(*) AS n, coalesce(sum((l > 0.5 * jac + 0.75 * (1 - 1.0 / m) + 1e-9)::BIGINT), 0)::BIGINT AS printed_fails, coalesce(sum((l > 0.5 * jac + 0.75 * (1 + 1.0 / m) + 1e-9)::BIGINT), 0)::BIGINT AS safe_fails FROM j"))
def lemma_overlap(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How often edit similarity exceeds the gram bound, with the printed and the corrected constant, on pairs one edit apart."""
    p = _token_pairs(spark, sf_dir).filter("levenshtein(a, b) = 1 and length(a) > 4 and length(b) > 4")
    jac, m = X.jaccard(X.grams(F.col("a"), 4), X.grams(F.col("b"), 4)), F.greatest(F.length("a"), F.length("b"))
    fails = lambda d: F.coalesce(F.sum((F.lit(1.0) - F.lit(1.0) / m > 0.5 * jac + 0.75 * d + 1e-9).cast("long")), F.lit(0))
    return p.agg(F.count(F.lit(1)).alias("n"), fails(F.lit(1.0) - F.lit(1.0) / m).alias("printed_fails"), fails(F.lit(1.0) + F.lit(1.0) / m).alias("safe_fails"))


@register("lemma_expectation")
def lemma_expectation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Mean over hash seeds of the gram bound against the similarity, and share of draws below (1 - delta) of it."""
    h, seeds = signature_size(0.5, 0.2), 8
    p, spec = _pairs(spark, sf_dir, spec=SPEC.but(with_token=False, h=h))
    p = S.with_similarity(p.filter(F.size("u") > 0), spec)
    bounds = F.array(*(S.gram_bound(F.col("u"), F.col("v"), F.col("w_u"), spec.but(seed=i), capped=False) for i in range(1, seeds + 1)))
    p = p.select("input_id", "similarity", bounds.alias("b"))
    p = p.select("similarity", F.aggregate("b", F.lit(0.0), lambda s, x: s + x / seeds).alias("mean"), (F.size(F.filter("b", lambda x: x <= 0.5 * F.col("similarity"))) / seeds).alias("low"))
    return p.agg(F.count(F.lit(1)).alias("n"), F.avg(F.col("mean") - F.col("similarity")).alias("slack"), F.avg((F.col("mean") < F.col("similarity") - 1e-9).cast("int")).alias("below"), F.avg("low").alias("tail"))


# --- index ------------------------------------------------------------------------------


def _index_sql(stop: int | None = 10_000, rel: str = "docref", **sig: object) -> str:
    return O.query(O.base(rel), O.index(stop, **sig), "SELECT gram, coord, col, freq, array_to_string(tids, ',') AS tids FROM idx")


def _index_query(name: str, rel: str = "docref", **changes: object) -> None:
    sig = {k: v for k, v in changes.items() if k in ("h", "with_token", "q")}

    @register(name, _index_sql(changes.get("stop_gram", 10_000), rel, **sig))
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        index = GramIndex.build(RELATIONS[rel][0](spark, sf_dir), RELATIONS[rel][1].but(**changes))
        return index.rows.withColumn("tids", F.when(F.col("tids").isNotNull(), F.concat_ws(",", F.col("tids").cast("array<string>"))))


_index_query("gram_index", with_token=False)
_index_query("gram_index_token")
_index_query("gram_index_token_only", h=0)
_index_query("gram_index_stop", rel="custref", stop_gram=500)
_index_query("gram_index_q3", q=3, h=3)


@register("postings", O.query(O.base("docref"), O.index(), "SELECT gram, coord, col, tid FROM post"))
def raw_postings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return postings(docref(spark, sf_dir), SPEC)


@register("index_stats", O.query(O.base("docref"), O.index(50), "SELECT coord, col, count(*) AS entries, sum(freq)::BIGINT AS n_postings, sum((tids IS NULL)::BIGINT)::BIGINT AS stop_grams, max(freq) AS largest FROM idx GROUP BY coord, col"))
def index_stats(spark: SparkSession, sf_dir: str) -> DataFrame:
    return GramIndex.build(docref(spark, sf_dir), SPEC.but(stop_gram=50)).stats()


@register("index_token_freq", O.query(O.base("docref"), "SELECT col, token, freq FROM vocab"))
def index_token_freq(spark: SparkSession, sf_dir: str) -> DataFrame:
    return GramIndex.build(docref(spark, sf_dir), SPEC).token_frequencies()


@register("io_model", O.query(O.base("docref"), O.index(), "m AS (SELECT count(*) / count(DISTINCT id)::DOUBLE AS m, count(DISTINCT id) AS n FROM rt)", "SELECT count(*) AS entries, sum(freq)::BIGINT AS n_postings, round(any_value(m), 6) AS mean_tokens, round(any_value(m) * 4 * 2 * any_value(n) + count(*) * 16, 6) AS io_cost FROM idx, m"))
def io_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    ref = docref(spark, sf_dir)
    return E.io_model(GramIndex.build(ref, SPEC).rows, X.token_table(ref, SPEC), SPEC)


@register("index_append", _index_sql(None))
def index_append(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The index of one part of the relation with the other part appended: as if built whole."""
    ref = docref(spark, sf_dir)
    odd = F.substring("a4", 5, 1).isin("1", "3", "5", "7", "9")
    index = GramIndex.build(ref.filter(~odd), SPEC.but(stop_gram=None)).append(ref.filter(odd))
    return index.rows.withColumn("tids", F.concat_ws(",", F.col("tids").cast("array<string>")))


@register("index_delete", O.query(O.REL["docref"].replace("docref AS", "allref AS"), "docref AS (SELECT * FROM allref WHERE a3 <> 'src0')", O.tokens("docref", "rt"), O.vocab("docref"), O.index(None), "SELECT gram, coord, col, freq, array_to_string(tids, ',') AS tids FROM idx"))
def index_delete(spark: SparkSession, sf_dir: str) -> DataFrame:
    ref = docref(spark, sf_dir)
    index = GramIndex.build(ref, SPEC.but(stop_gram=None)).delete(ref.filter("a3 = 'src0'"))
    return index.rows.withColumn("tids", F.concat_ws(",", F.col("tids").cast("array<string>")))


#: Lists above this length are left out of the index that is changed.
_CHANGED_STOP = 50


@register("index_append_stop", _index_sql(_CHANGED_STOP))
def index_append_stop(spark: SparkSession, sf_dir: str) -> DataFrame:
    """An index with stop grams, saved and read again, to which the other part of the relation is appended: as if built whole."""
    ref = docref(spark, sf_dir)
    odd = F.substring("a4", 5, 1).isin("1", "3", "5", "7", "9")
    index = GramIndex.build(ref.filter(~odd), SPEC.but(stop_gram=_CHANGED_STOP)).saved().append(ref.filter(odd)).saved()
    return index.rows.withColumn("tids", F.when(F.col("tids").isNotNull(), F.concat_ws(",", F.col("tids").cast("array<string>"))))


@register("index_delete_stop", O.query(O.REL["docref"].replace("docref AS", "allref AS"), "docref AS (SELECT * FROM allref WHERE a3 <> 'src0')", O.tokens("docref", "rt"), O.vocab("docref"), O.index(_CHANGED_STOP), "SELECT gram, coord, col, freq, array_to_string(tids, ',') AS tids FROM idx"))
def index_delete_stop(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tuples go from an index with stop grams: keys that fall to the threshold get their lists back."""
    ref = docref(spark, sf_dir)
    index = GramIndex.build(ref, SPEC.but(stop_gram=_CHANGED_STOP)).saved().delete(ref.filter("a3 = 'src0'")).saved()
    return index.rows.withColumn("tids", F.when(F.col("tids").isNotNull(), F.concat_ws(",", F.col("tids").cast("array<string>"))))


# --- lookups ----------------------------------------------------------------------------


_MATCHES = "SELECT input_id, rnk, tid, round(similarity, 6) AS similarity FROM matches"


def _lookup_query(name: str, rel: str = "docref", profile: str = "D2", n: int | None = None, **changes: object) -> None:
    sig = {k: v for k, v in changes.items() if k in ("h", "with_token", "q")}
    k, c = changes.get("k", 1), changes.get("c", 0.0)

    @register(name, O.query(*O.score_lookup(rel, profile, str(n) if n else None, k=k, c=c, stop=changes.get("stop_gram", RELATIONS[rel][1].stop_gram), **sig), _MATCHES))
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        ref, spec = RELATIONS[rel][0](spark, sf_dir), RELATIONS[rel][1].but(**changes)
        return L.score_lookup(inputs_of(ref, profile, n, spec), L.Store.build(ref, spec))


_lookup_query("score_lookup_q2", with_token=False)
_lookup_query("score_lookup_qt2")
_lookup_query("score_lookup_qt0", h=0)
_lookup_query("score_lookup_qt1_d1", profile="D1", h=1)
_lookup_query("score_lookup_org_k3", rel="orgref", profile="D3", k=3)
_lookup_query("score_lookup_stop", stop_gram=100)
_lookup_query("score_lookup_cust", rel="custref", n=FEW_INPUTS, stop_gram=500)
_lookup_query("score_lookup_part_k3", rel="partref", n=FEW_INPUTS, k=3, stop_gram=100)


@register("probes", O.query(*O.score_lookup("docref")[:5], "SELECT input_id, col, token, coord, gram, rnk, round(w, 6) AS w FROM probes"))
def probe_list(spark: SparkSession, sf_dir: str) -> DataFrame:
    ref = docref(spark, sf_dir)
    store = L.Store.build(ref, SPEC, index=False)
    return L.probes(store.inputs(inputs_of(ref, "D2")), SPEC).select("input_id", "col", "token", "coord", "gram", "rnk", "w")


@register("candidate_scores", O.query(*O.score_lookup("docref")[:6], "SELECT input_id, tid, round(score, 6) AS score, first_rnk FROM scores"))
def candidate_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    ref = docref(spark, sf_dir)
    store = L.Store.build(ref, SPEC)
    return L.candidate_scores(L.probes(store.inputs(inputs_of(ref, "D2")), SPEC), store.index, SPEC).select("input_id", "tid", "score", "first_rnk")


@register("fetch_stop_trace", O.query(*O.score_lookup("docref", "S0", str(FEW_INPUTS))[:5],
  """seen AS (SELECT input_id, rnk, sum(w) OVER (PARTITION BY input_id ORDER BY rnk) AS w_seen, sum(w) OVER (PARTITION BY input_id) AS w_all FROM probes),
  hit AS (SELECT p.input_id, p.rnk, p.w, unnest(tids) AS tid FROM probes p JOIN idx i ON i.gram = p.gram AND i.coord = p.coord AND i.col = p.col WHERE tids IS NOT NULL),
  upto AS (SELECT s.input_id, s.rnk, tid, sum(w) AS score FROM seen s JOIN hit h ON h.input_id = s.input_id AND h.rnk <= s.rnk GROUP BY ALL),
  led AS (SELECT *, row_number() OVER (PARTITION BY input_id, rnk ORDER BY round(score, 9) DESC, tid) AS rk FROM upto),
  two AS (SELECT input_id, rnk, max(score) FILTER (rk = 1) AS s_k, coalesce(max(score) FILTER (rk = 2), 0) AS s_next FROM led WHERE rk <= 2 GROUP BY ALL)""",
  "SELECT t.input_id, t.rnk, round(s_k, 6) AS s_k, round(s_next, 6) AS s_next, round(w_seen, 6) AS w_seen, s_k / w_seen * w_all > s_next + w_all - w_seen + 1e-12 AS fetch FROM two t JOIN seen s ON s.input_id = t.input_id AND s.rnk = t.rnk"))
def fetch_stop_trace(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What the fetching test sees after each probe."""
    ref = docref(spark, sf_dir)
    store = L.Store.build(ref, SPEC)
    p = written(L.probes(store.inputs(inputs_of(ref, "S0", FEW_INPUTS)), SPEC), "probes")
    return L.probe_trace(p, store.index).drop("w_all")


_AGREE_ALL = _AGREE.replace("SELECT p.input_id, i.col", "SELECT p.input_id, p.tid, i.col")
_RANKS = """terms AS (SELECT input_id, tid, col, pos, any_value(w) AS w, max(CASE WHEN b IS NOT NULL THEN least(1, 0.5 * agree + 0.75) END) AS g, max(CASE WHEN b IS NOT NULL THEN 0.5 * (0.5 * agree + CASE WHEN a = b THEN 0.5 ELSE 0 END) + 0.75 END) AS t FROM ag GROUP BY input_id, tid, col, pos),
  bounds AS (SELECT x.input_id, x.tid, sum(w * coalesce(g, 0)) / any_value(w_u) AS g, sum(w * coalesce(t, 0)) / any_value(w_u) AS t FROM terms x JOIN wu ON wu.input_id = x.input_id GROUP BY x.input_id, x.tid),
  firsts AS (SELECT b.input_id, arg_max(b.tid, (round(g, 9), -b.tid)) AS g, arg_max(b.tid, (round(t, 9), -b.tid)) AS t, arg_max(b.tid, (round(similarity, 9), -b.tid)) AS s FROM bounds b JOIN sims s ON s.input_id = b.input_id AND s.tid = b.tid GROUP BY b.input_id)"""


@register("rank_agreement", O.query(*O.score_lookup("docref", "S0", str(FEW_INPUTS))[:6], "pairs AS (SELECT s.input_id, s.tid FROM scores s JOIN wu ON wu.input_id = s.input_id WHERE score >= 0.4 * w_u - 1e-9)", O.costs("pairs"), _ALL_SIG, _AGREE_ALL, _RANKS, "SELECT count(*) AS n, round(avg((g = t)::INT), 6) AS gram_as_token, round(avg((g = s)::INT), 6) AS gram_as_exact, round(avg((t = s)::INT), 6) AS token_as_exact FROM firsts"))
def rank_agreement(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How often the bound with tokens puts the same candidate first as the bound from grams alone, and as the similarity."""
    ref, spec = docref(spark, sf_dir), SPEC.but(c=0.4, adjust="none")
    store = L.Store.build(ref, spec)
    u = store.inputs(inputs_of(ref, "S0", FEW_INPUTS))
    near = L.candidates(L.candidate_scores(L.probes(u, spec), store.index, spec), spec).select("input_id", "tid")
    v = store.tuples.select(F.col("id").alias("__tid"), F.col("tokens").alias("v"))
    both = near.join(v, F.col("tid") == F.col("__tid")).join(u.select(F.col("input_id").alias("__in"), "u", "w_u"), F.col("input_id") == F.col("__in"))
    gram = S.gram_bound(F.col("u"), F.col("v"), F.col("w_u"), spec.but(with_token=False))
    token = S.gram_token_bound(F.col("u"), F.col("v"), F.col("w_u"), spec)
    rows = S.with_similarity(both, spec).select("input_id", "tid", gram.alias("g"), token.alias("t"), "similarity")
    first = lambda c: F.max_by("tid", F.struct(F.round(c, 9), -F.col("tid")))
    best = rows.groupBy("input_id").agg(first("g").alias("g"), first("t").alias("t"), first("similarity").alias("s"))
    share = lambda a, b: F.avg((F.col(a) == F.col(b)).cast("int"))
    return best.agg(F.count(F.lit(1)).alias("n"), share("g", "t").alias("gram_as_token"), share("g", "s").alias("gram_as_exact"), share("t", "s").alias("token_as_exact"))


_FLOOR = 0.6


@register("candidates_floor", O.query(*O.score_lookup("docref")[:6], f"SELECT s.input_id, tid, round(score, 6) AS score FROM scores s JOIN wu ON wu.input_id = s.input_id WHERE score >= w_u * {_FLOOR} - 1e-9"))
def candidates_floor(spark: SparkSession, sf_dir: str) -> DataFrame:
    """With admission: tuples first met too late are never taken up, and the same candidates come out."""
    ref, spec = docref(spark, sf_dir), SPEC.but(c=_FLOOR, adjust="none")
    store = L.Store.build(ref, spec)
    return L.candidates(L.candidate_scores(L.probes(store.inputs(inputs_of(ref, "D2")), spec), store.index, spec, admission=True), spec).select("input_id", "tid", "score")


@register("admission", O.query(*O.score_lookup("docref")[:6], f"""pt AS (SELECT input_id, rnk, sum(w) OVER (PARTITION BY input_id ORDER BY rnk ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS ahead FROM probes),
  a AS (SELECT s.*, ahead >= w_u * {_FLOOR} - 1e-9 AS admitted FROM scores s JOIN pt ON pt.input_id = s.input_id AND pt.rnk = first_rnk JOIN wu ON wu.input_id = s.input_id)""",
  "SELECT count(*) AS touched, sum(admitted::BIGINT)::BIGINT AS admitted FROM a"))
def admission(spark: SparkSession, sf_dir: str) -> DataFrame:
    ref, spec = docref(spark, sf_dir), SPEC.but(c=_FLOOR, adjust="none")
    store = L.Store.build(ref, spec)
    p = L.probes(store.inputs(inputs_of(ref, "D2")), spec)
    count = lambda on: L.candidate_scores(p, store.index, spec, on).agg(F.count(F.lit(1)).alias("n"))
    return count(False).select(F.col("n").alias("touched")).join(count(True).select(F.col("n").alias("admitted")))


_SCAN = [O.base("docref"), O.dirty("docref", "S0", str(FEW_INPUTS)), O.prepared(), "pairs AS (SELECT input_id, tid FROM inputs, docref)"]


@register("scan_lookup", O.query(*_SCAN, O.costs("pairs"), O.top(3), _MATCHES))
def scan_lookup(spark: SparkSession, sf_dir: str) -> DataFrame:
    ref, spec = docref(spark, sf_dir), SPEC.but(k=3)
    return L.scan_lookup(inputs_of(ref, "S0", FEW_INPUTS), L.Store.build(ref, spec, index=False))


@register("scan_threshold", O.query(*_SCAN, O.costs("pairs"), O.top(None, 0.5), _MATCHES))
def scan_threshold(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All matches of similarity 0.5 or more."""
    ref, spec = docref(spark, sf_dir), SPEC.but(k=None, c=0.5)
    return L.scan_lookup(inputs_of(ref, "S0", FEW_INPUTS), L.Store.build(ref, spec, index=False))


@register("scan_lookup_edit", O.query(*_SCAN, f"sims AS (SELECT input_id, r.tid, 1 - levenshtein({_all('i')}, {_all('r')}) / greatest(length({_all('i')}), length({_all('r')}))::DOUBLE AS similarity FROM inputs i, docref r)", O.top(3), _MATCHES))
def scan_lookup_edit(spark: SparkSession, sf_dir: str) -> DataFrame:
    ref, spec = docref(spark, sf_dir), SPEC.but(k=3)
    return L.scan_lookup(inputs_of(ref, "S0", FEW_INPUTS), L.Store.build(ref, spec, index=False), "edit_string")


@register("early_stop_lookup", O.query(*O.score_lookup("docref"), O.early_stop(O.DOUBLING), _MATCHES.replace("matches", "answers")))
def early_stop_lookup(spark: SparkSession, sf_dir: str) -> DataFrame:
    ref = docref(spark, sf_dir)
    return L.early_stop_lookup(inputs_of(ref, "D2"), L.Store.build(ref, SPEC).saved())


@register("early_stop_safe", O.query(*O.score_lookup("docref", stop=None), _MATCHES))
def early_stop_safe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """With the safe bound and no stop grams the answers are those of the plain scored lookup."""
    ref, spec = docref(spark, sf_dir), SPEC.but(bound="safe", stop_gram=None)
    return L.early_stop_lookup(inputs_of(ref, "D2"), L.Store.build(ref, spec).saved())


@register("replay_counters", O.query(*O.score_lookup("docref"), O.early_stop(O.EVERY_PROBE), """SELECT c.input_id, a.tid, round(similarity, 6) AS similarity, lookups, tids_processed, tids_admitted, fetched, early AS stopped_early
  FROM counted c LEFT JOIN answers a ON a.input_id = c.input_id WHERE lookups > 0"""))  # fmt: skip
def replay_counters(spark: SparkSession, sf_dir: str) -> DataFrame:
    ref = docref(spark, sf_dir)
    return replay_lookup(inputs_of(ref, "D2"), L.Store.build(ref, SPEC).saved())


@register("token_overlap_lookup", O.query(*O.score_lookup("docref")[:3], "sims AS (SELECT i.id AS input_id, r.id AS tid, sum(i.w) / any_value(w_u) AS similarity FROM iw i JOIN rt r ON r.col = i.col AND r.token = i.token JOIN wu ON wu.input_id = i.id GROUP BY 1, 2)", O.top(1), _MATCHES))
def token_overlap_lookup(spark: SparkSession, sf_dir: str) -> DataFrame:
    ref = docref(spark, sf_dir)
    return L.token_overlap_lookup(inputs_of(ref, "D2"), L.Store.build(ref, SPEC, index=False))


_SAME = " AND ".join(f"i.a{i} IS NOT DISTINCT FROM r.a{i}" for i in range(1, 5))


@register("exact_lookup", O.query(O.REL["docref"], O.dirty("docref", "D3", O.half("docref")), f"SELECT input_id, min(tid) AS tid FROM inputs i JOIN docref r ON {_SAME} GROUP BY input_id"))
def exact_lookup(spark: SparkSession, sf_dir: str) -> DataFrame:
    ref = docref(spark, sf_dir)
    return L.exact_lookup(inputs_of(ref, "D3"), ref, SPEC)


@register("prefix_lookup", O.query(O.REL["docref"], O.dirty("docref", "D2", O.half("docref")), "SELECT input_id, tid, left(i.a1, 8) AS start FROM inputs i JOIN docref r ON left(lower(i.a1), 8) = left(lower(r.a1), 8)"))
def prefix_lookup(spark: SparkSession, sf_dir: str) -> DataFrame:
    ref = docref(spark, sf_dir)
    return L.prefix_lookup(inputs_of(ref, "D2"), ref, "a1", 8)


_ROUTES = f"""valid AS (SELECT input_id, min(r.tid) AS tid FROM inputs i JOIN docref r ON {_SAME} GROUP BY input_id),
routes AS (SELECT input_id, 'valid' AS route, tid, 1.0::DOUBLE AS similarity FROM valid UNION ALL
  SELECT i.input_id, CASE WHEN similarity >= 0.75 THEN 'corrected' ELSE 'review' END, CASE WHEN similarity >= 0.75 THEN tid END, coalesce(similarity, 0) FROM inputs i LEFT JOIN matches m ON m.input_id = i.input_id WHERE i.input_id NOT IN (SELECT input_id FROM valid))"""


@register("clean_routes", O.query(*O.score_lookup("docref", "D3"), _ROUTES, "SELECT input_id, route, tid, round(similarity, 6) AS similarity FROM routes"))
def clean_routes(spark: SparkSession, sf_dir: str) -> DataFrame:
    ref = docref(spark, sf_dir)
    return L.clean(inputs_of(ref, "D3"), L.Store.build(ref, SPEC), 0.75)


@register("self_duplicates", O.query(O.base("docref"), O.index(None), "inputs AS (SELECT tid AS input_id, a1, a2, a3, a4 FROM docref)", O.prepared(), O.probes(), O.SCORES,
  "near AS (SELECT s.* FROM scores s JOIN wu ON wu.input_id = s.input_id WHERE s.input_id <> s.tid AND score >= 0.6 * w_u - 1e-9)", O.costs("near"), "SELECT input_id, tid, round(similarity, 6) AS similarity FROM sims WHERE round(similarity, 9) >= 0.8"))
def self_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tuples of the relation that are much alike: the relation looked up in itself, by score 0.6 and similarity 0.8, common words and all."""
    return near_pairs(docref(spark, sf_dir))


def near_pairs(ref: DataFrame) -> DataFrame:
    spec = SPEC.but(c=0.6, stop_gram=None, adjust="none")  # candidates are defined by their score here
    store = L.Store.build(ref, spec)
    u = store.inputs(ref.withColumnRenamed("tid", "input_id"))
    near = L.floor_candidates(L.probes(u, spec), store.index, spec).filter("input_id <> tid")
    return L.verified(near, u, store).withColumn("similarity", F.round("similarity", 9)).filter(F.col("similarity") >= 0.8)


# --- errors and evaluation ----------------------------------------------------------------


@register("seeds", O.query(O.REL["docref"], O.seeds("docref", str(FEW_INPUTS)), "SELECT * FROM seeds"))
def seeds(spark: SparkSession, sf_dir: str) -> DataFrame:
    return D.sample_seeds(docref(spark, sf_dir), FEW_INPUTS)


def _dirty_query(name: str, rel: str, profile: str, mode: str = "uniform", only: int | None = None) -> None:
    @register(name, O.query(O.base(rel), O.dirty(rel, profile, O.half(rel), mode=mode, only=only), "SELECT * FROM inputs"))
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        ref, spec = RELATIONS[rel][0](spark, sf_dir), RELATIONS[rel][1]
        freqs = W.token_frequencies(X.token_table(ref, spec)) if mode == "frequency" else None
        out = inputs_of(ref, profile, spec=spec, mode=mode, freqs=freqs, only=only)
        return out.withColumn("kinds", F.concat_ws("", F.col("kinds").cast("array<string>")))


_dirty_query("dirty_type1", "docref", "D2")
_dirty_query("dirty_type1_d1", "docref", "D1")
_dirty_query("dirty_type2", "docref", "S0", "frequency")
_dirty_query("dirty_cust", "custref", "D2")
_dirty_query("dirty_part", "partref", "D3")
_dirty_query("dirty_transposed", "partref", "D1", only=6)


@register("error_mix", O.query(O.REL["docref"], O.dirty("docref", "D1", O.half("docref")), "k AS (SELECT c AS col, substr(kinds, c, 1)::BIGINT AS kind FROM inputs, (SELECT unnest(range(1, 5)) AS c))", "SELECT col, kind, count(*) AS n FROM k GROUP BY col, kind"))
def error_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = inputs_of(docref(spark, sf_dir), "D1").select(F.posexplode("kinds").alias("p", "kind"))
    return rows.groupBy((F.col("p") + 1).alias("col"), "kind").agg(F.count(F.lit(1)).alias("n"))


_ACC = "SELECT count(*) AS n, coalesce(sum((m.tid = seed_tid)::BIGINT), 0)::BIGINT AS hits, round(avg(coalesce(m.tid = seed_tid, false)::INT), 6) AS accuracy FROM inputs i LEFT JOIN matches m ON m.input_id = i.input_id AND rnk = 1"


def _similarity_accuracy(name: str, rel: str, mode: str, similarity: str) -> None:
    body = [O.costs("pairs")] if similarity == "transform" else [f"sims AS (SELECT input_id, r.tid, 1 - levenshtein({_all('i')}, {_all('r')}) / greatest(length({_all('i')}), length({_all('r')}))::DOUBLE AS similarity FROM inputs i, {rel} r)"]

    @register(name, O.query(O.base(rel), O.dirty(rel, "S0", str(FEW_INPUTS), mode=mode), O.prepared(), f"pairs AS (SELECT input_id, tid FROM inputs, {rel})", *body, O.top(1), _ACC))
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        ref, spec = RELATIONS[rel][0](spark, sf_dir), RELATIONS[rel][1]
        freqs = W.token_frequencies(X.token_table(ref, spec)) if mode == "frequency" else None
        inputs = inputs_of(ref, "S0", FEW_INPUTS, spec, mode=mode, freqs=freqs)
        return E.seed_accuracy(L.scan_lookup(inputs, L.Store.build(ref, spec, index=False), similarity), inputs)


for _mode, _label in (("uniform", "type1"), ("frequency", "type2")):
    for _kind, _short in (("transform", "transform"), ("edit_string", "edit")):
        _similarity_accuracy(f"accuracy_{_short}_{_label}", "docref", _mode, _kind)
        _similarity_accuracy(f"accuracy_{_short}_{_label}_org", "orgref", _mode, _kind)


def _strategy_accuracy(name: str, profile: str, changes: dict) -> None:
    @register(name, O.query(*O.score_lookup("docref", profile, **changes), _ACC))
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        ref, spec = docref(spark, sf_dir), SPEC.but(**changes)
        inputs = inputs_of(ref, profile)
        return E.seed_accuracy(L.score_lookup(inputs, L.Store.build(ref, spec)), inputs)


for _name, _changes in STRATEGIES:
    for _profile in ("D1", "D2", "D3"):
        _strategy_accuracy(f"accuracy_{_name}_{_profile.lower()}", _profile, _changes)


def _size_query(name: str, changes: dict) -> None:
    sql = O.query(*O.score_lookup("docref", **changes)[:6], "c AS (SELECT input_id, count(*) AS c FROM scores GROUP BY input_id)", "l AS (SELECT input_id, sum(coalesce(len(tids), 0)) AS t, count(*) AS l FROM probes p LEFT JOIN idx i ON i.gram = p.gram AND i.coord = p.coord AND i.col = p.col GROUP BY input_id)",
        "SELECT count(*) AS n, round(avg(coalesce(c, 0)), 6) AS candidates, round(avg(coalesce(t, 0)), 6) AS tids_processed, round(avg(coalesce(l, 0)), 6) AS lookups FROM inputs i LEFT JOIN c ON c.input_id = i.input_id LEFT JOIN l ON l.input_id = i.input_id")

    @register(name, sql)
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        ref, spec = docref(spark, sf_dir), SPEC.but(**changes)
        return E.candidate_sizes(inputs_of(ref, "D2"), L.Store.build(ref, spec), spec)


def _early_query(name: str, profile: str, changes: dict) -> None:
    mean = lambda cond, x: f"round(avg({x}) FILTER ({cond}), 6) AS"
    measures = f"SELECT count(*) AS n, round(avg(early::INT), 6) AS early_fraction, {mean('early', 'fetched')} fetched_early, {mean('NOT early', 'fetched')} fetched_late, {mean('true', 'tids_processed')} tids_processed, {mean('true', 'lookups')} lookups FROM counted"

    @register(name, O.query(*O.score_lookup("docref", profile, **changes), O.early_stop(O.DOUBLING), measures))
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        ref, spec = docref(spark, sf_dir), SPEC.but(**changes)
        return E.early_stop_measures(inputs_of(ref, profile), L.Store.build(ref, spec).saved())


for _name, _changes in STRATEGIES:
    _size_query(f"candidate_size_{_name}", _changes)
    for _profile in ("D1", "D2", "D3"):
        _early_query(f"early_fraction_{_name}_{_profile.lower()}", _profile, _changes)


def _ablation(name: str, rel: str, profile: str, changes: dict, only: int | None = None, mode: str = "exact", buckets: int = 0, sql: str | None = None) -> None:
    @register(name, sql)
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        ref, spec = RELATIONS[rel][0](spark, sf_dir), RELATIONS[rel][1].but(**changes)
        inputs = inputs_of(ref, profile, spec=spec, only=only)
        weights = W.TokenWeights.build(ref, spec, mode, buckets)
        return E.seed_accuracy(L.score_lookup(inputs, L.Store.build(ref, spec, weights=weights)), inputs)


for _b in (64, 256, 1024):
    _ablation(f"bucket_ablation_{_b}", "docref", "D2", {}, mode="bounded", buckets=_b, sql=O.query(*O.score_lookup("docref", buckets=_b), _ACC))
for _s in (20, 100):
    _ablation(f"stop_ablation_{_s}", "docref", "D2", {"stop_gram": _s}, sql=O.query(*O.score_lookup("docref", stop=_s), _ACC))
_ablation("colweight_ablation", "docref", "D2", {"column_weights": COLUMN_WEIGHTS}, sql=O.query(*O.score_lookup("docref", column_weights=COLUMN_WEIGHTS), _ACC))
for _t in (None, "avg", "min", "max", 0.1):
    _ablation(f"trans_ablation_{'off' if _t is None else str(_t).replace('.', '')}", "orgref", "D1", {"transposition": _t}, only=6, sql=O.query(*O.score_lookup("orgref", "D1", only=6, transposition=_t), _ACC))
for _c in (0.0, 0.25, 0.5, 1.0):
    _ablation(f"cins_ablation_{int(_c * 100)}", "docref", "D2", {"c_ins": _c}, sql=O.query(*O.score_lookup("docref", c_ins=_c), _ACC))
for _q in (3, 5):
    _ablation(f"q_ablation_{_q}", "docref", "D2", {"q": _q}, sql=O.query(*O.score_lookup("docref", q=_q), _ACC))


from refmatch import workloads as _workloads  # noqa: E402, F401  registers its queries here
from refmatch import reports as _reports  # noqa: E402, F401, I001  as above, on those of workloads
