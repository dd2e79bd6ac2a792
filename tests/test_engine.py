"""Index maintenance and layout, early stop against replay, feeds, SQL surface."""

import uuid

import pytest
from pyspark.sql import functions as F

from refmatch import catalog as C
from refmatch.operators import lookup as L
from refmatch.operators.gram_index import GramIndex
from refmatch.operators.replay import replay_lookup
from refmatch.plans.planner import Sizes, choose_join, choose_method
from refmatch.sources import feed_source
from refmatch.sources import relations as R
from refmatch.spec import MatchSpec
from tests.conftest import DATA


@pytest.fixture(scope="module")
def store(spark):
    return L.Store.build(R.docref(spark, DATA), MatchSpec()).saved()


@pytest.fixture(scope="module")
def inputs(spark):
    return C.inputs_of(R.docref(spark, DATA), "D2")


def rows(df, *names):
    return sorted(tuple(r[n] for n in names) for r in df.collect())


def test_early_stop_equals_replay(store, inputs):
    loop = L.early_stop_lookup(inputs, store, "unit", counters=True)
    replay = replay_lookup(inputs, store)
    names = ("input_id", "lookups", "tids_processed", "stopped_early")
    assert rows(loop, *names) == rows(replay, *names)
    assert rows(L.early_stop_lookup(inputs, store, "unit"), "input_id", "similarity") == rows(replay.filter("tid is not null"), "input_id", "similarity")


def test_schedules_agree_under_the_safe_bound(spark, inputs):
    spec = MatchSpec(bound="safe", stop_gram=None)
    safe = L.Store.build(R.docref(spark, DATA), spec).saved()
    want = rows(L.score_lookup(inputs, safe), "input_id", "tid")
    assert rows(L.early_stop_lookup(inputs, safe, "unit"), "input_id", "tid") == want
    assert rows(L.early_stop_lookup(inputs, safe), "input_id", "tid") == want


def test_admission_keeps_candidates(store, inputs):
    spec = MatchSpec(c=0.5, adjust="none")
    p = L.probes(store.inputs(inputs), spec)
    on, off = (L.candidates(L.candidate_scores(p, store.index, spec, a), spec) for a in (True, False))
    assert rows(on, "input_id", "tid") == rows(off, "input_id", "tid")


def test_index_layouts(spark, store, inputs, tmp_path):
    name = f"idx_{uuid.uuid4().hex[:8]}"
    spark.sql("create database if not exists default")
    store.index.save(name, 4)
    loaded = GramIndex.load(spark, name, MatchSpec())
    assert rows(loaded.rows.select("gram", "coord", "col", "freq"), "gram", "coord", "col", "freq") == rows(store.index.rows, "gram", "coord", "col", "freq")
    plan = L.probes(store.inputs(inputs), MatchSpec()).hint("shuffle_hash").join(loaded.rows.select("gram", "coord", "col", "tids").hint("merge"), ["gram", "coord", "col"])._jdf.queryExecution().toString()
    index_side = plan.split("== Physical Plan ==")[1].split(f"default.{name}")[0].rsplit("Join", 1)[1]
    assert "Exchange hashpartitioning(gram" not in index_side.split("FileScan")[-1]
    spark.sql(f"drop table {name}")
    spark.conf.unset("spark.sql.requireAllClusterKeysForCoPartition")
    store.index.save_files(f"file://{tmp_path}/idx", 4)
    assert spark.read.parquet(f"file://{tmp_path}/idx").count() == store.index.rows.count()


def test_routes_as_a_stream_equal_the_batch(spark, store, tmp_path):
    from refmatch.streaming import feed as S

    ref = R.docref(spark, DATA)
    f = C.inputs_of(ref, "D3").drop("seed_tid", "kinds").withColumn("user_id", F.col("input_id") % 7).withColumn("ts", F.timestamp_seconds(F.col("input_id") * 3600))
    f.repartition(3).write.parquet(f"{tmp_path}/feed")
    for _ in range(2):  # the second run finds its checkpoint and adds nothing
        S.route_stream(S.read_feed(spark, f"{tmp_path}/feed"), store, f"{tmp_path}/out", f"{tmp_path}/check").awaitTermination()
    got = spark.read.parquet(f"{tmp_path}/out")
    assert rows(got, "input_id", "route") == rows(L.clean(f, store, 0.75), "input_id", "route")
    routes = f.join(got.select(F.col("input_id").alias("i"), "route"), F.col("input_id") == F.col("i")).select("input_id", "user_id", "ts", "route")
    routes.write.parquet(f"{tmp_path}/routes")
    stream = spark.readStream.schema(routes.schema).parquet(f"{tmp_path}/routes")
    tally = S.run_to_table(S.user_tally(stream), f"{tmp_path}/tally", "update")
    want = routes.groupBy("user_id").agg(F.count(F.lit(1)).alias("n"), F.sum((F.col("route") == "corrected").cast("long")).alias("corrected"))
    assert rows(tally.groupBy("user_id").agg(F.max("n").alias("n"), F.max("corrected").alias("corrected")), "user_id", "n", "corrected") == rows(want, "user_id", "n", "corrected")
    total = routes.count()
    for kind in ("tumbling", "sliding", "session"):
        counted = S.run_to_table(S.windowed_counts(stream, kind), f"{tmp_path}/w_{kind}", "append").agg(F.sum("n")).first()[0] or 0
        assert 0 < counted <= total * (1 if kind != "sliding" else 60)


def test_repeats_get_the_route_of_their_tuple(spark, store):
    """Repeated tuples, with nulls too, are routed like each on its own; an empty feed gives no rows."""
    f = C.inputs_of(R.docref(spark, DATA), "D3", 12).drop("seed_tid", "kinds").withColumn("a2", F.when(F.col("input_id") % 2 == 0, F.col("a2")))
    again = f.unionByName(f.withColumn("input_id", F.col("input_id") + 1_000_000))
    assert rows(L.clean_repeats(again, store, 0.75), "input_id", "route", "tid") == rows(L.clean(again, store, 0.75), "input_id", "route", "tid")
    assert L.clean_repeats(f.filter("false"), store, 0.75).count() == 0


def test_planner():
    assert choose_method(Sizes(3, 10**6, False)) == "scan" and choose_method(Sizes(10**4, 10**6, True)) == "early_stop" and choose_method(Sizes(10**4, 10**6, True), 0.8) == "score"
    assert choose_join(10) == "broadcast" and choose_join(10**9) == "shuffle"


def test_sql_surface(spark, store):
    from refmatch import sqlapi

    sqlapi.register(spark, store)
    assert [r[0] for r in spark.sql("select gram from qgrams('boeing', 3) order by pos").collect()] == ["boe", "oei", "ein", "ing"]
    u = "array(named_struct('col', 1, 'pos', 1, 'token', 'beoing', 'w', 1.0D))"
    v = "array(named_struct('col', 1, 'pos', 1, 'token', 'boeing', 'w', 1.0D))"
    assert spark.sql(f"select transform_cost({u}, {v}) as c").first()["c"] == pytest.approx(1 / 3)
    assert spark.sql("select count(*) from gram_index").first()[0] == store.index.rows.count()


def test_data_source(spark):
    feed_source.register(spark)
    df = spark.read.format("dirty_tuples").option("rows", 20).load()
    assert df.count() == 20 and df.select("input_id").distinct().count() == 20


def test_near_pairs_of_common_words(spark):
    """Copies that share only words and grams of far more than 100 tuples are linked, as by all lists gathered and by the scan."""
    words = ["alpha", "bravo", "charlie", "delta"]
    ref = spark.createDataFrame([(i, f"{words[i % 4]} common", words[i // 4 % 4], "web", f"{i % 2:05d}") for i in range(480)] + [(1000 + i, f"rare{i} x{i}", f"y{i}", f"z{i}", f"{i + 7:05d}") for i in range(40)], "tid long, a1 string, a2 string, a3 string, a4 string").cache()
    got = {(r["input_id"], r["tid"]): r["similarity"] for r in C.near_pairs(ref).collect()}
    spec = MatchSpec(c=0.6, stop_gram=None, adjust="none")
    store = L.Store.build(ref, spec)
    u = store.inputs(ref.withColumnRenamed("tid", "input_id"))
    a = L.candidates(L.candidate_scores(L.probes(u, spec), store.index, spec), spec)
    assert rows(L.floor_candidates(L.probes(u, spec), store.index, spec), "input_id", "tid") == rows(a, "input_id", "tid")
    scan = L.scan_lookup(ref.withColumnRenamed("tid", "input_id"), L.Store.build(ref, spec.but(c=0.8, k=None), index=False))
    want = scan.join(a.select(F.col("input_id").alias("i"), F.col("tid").alias("t")), (F.col("input_id") == F.col("i")) & (F.col("tid") == F.col("t"))).filter("input_id <> tid")
    assert len(got) > 480 * 14 and got == {(r["input_id"], r["tid"]): r["similarity"] for r in want.collect()}


def test_feed_routes_do_not_hang_on_size(spark):
    """A misspelt name is corrected among 15,000 customers, whose nations, regions and segments have 600 and more each, as among 150."""
    from refmatch.workloads import _FEED_SPEC

    ref = spark.range(15_000).selectExpr("id AS tid", "concat('Customer#', lpad(id, 9, '0')) AS a1", "concat('NATION_', id % 25) AS a2", "concat('REGION', id % 5) AS a3", "concat('SEGMENT', id div 25 % 5) AS a4")
    feed = ref.filter("tid in (7, 58, 141)").selectExpr("tid AS input_id", "replace(a1, 'Customer', 'Custmer') AS a1", "a2", "a3", "a4")
    for n in (150, 15_000):
        got = {r["input_id"]: r["route"] for r in L.clean_repeats(feed, L.Store.build(ref.filter(f"tid < {n}"), _FEED_SPEC), 0.75).collect()}
        assert got == dict.fromkeys((7, 58, 141), "corrected"), n


def test_passages_anywhere_in_any_document(spark):
    """A passage is found inside a line, past its first words, across lines, in other languages and scripts, and in short texts."""
    from refmatch.workloads import passage_tenths

    words = [f"benchword{i}" for i in range(12)]
    items = spark.createDataFrame([(1, " ".join(words)), (2, "caf\u00e9 na\u00efve stra\u00dfe \u00fcber"), (3, None)], "item_id long, text string")
    texts = [("en", "some lead of other text " + " ".join(words[2:10]) + " and a tail"), (None, "Caf\u00c9 na\u00efve, Stra\u00dfe \u00fcber!"), ("de", "vorher\n" + " ".join(words[4:8]) + "\n" + " ".join(words[8:12])), ("en", None)]
    got = {r["tenth"]: r["n"] for r in passage_tenths(spark.createDataFrame(texts, "lang string, text string"), R.windows(items, "tid")).collect()}
    assert got[1.0] == 3


def test_all_matches_are_not_stopped_early(spark, inputs):
    """With k = None the planner's choice gives what the scored lookup gives."""
    from refmatch.plans.planner import lookup

    all_store = L.Store.build(R.docref(spark, DATA), MatchSpec(k=None, c=0.3)).saved()
    got, want = (rows(f(inputs, all_store), "input_id", "rnk", "tid", "similarity") for f in (lookup, L.score_lookup))
    assert got == want and max(r[1] for r in got) > 1


def test_changed_index_equals_one_built_anew(spark):
    """Stop grams that appear, stay and vanish, after saving and loading; keys that no change touches keep their rows."""
    ref = spark.createDataFrame([(i, f"Boeing plant{i % 3}", "Seattle", "WA", f"{i:05d}") for i in range(30)], "tid long, a1 string, a2 string, a3 string, a4 string")
    spec = MatchSpec(stop_gram=12)
    same = lambda x, part: rows(x.rows.withColumn("t", F.array_join("tids", ",")).fillna("-"), "gram", "coord", "col", "freq", "t") == rows(GramIndex.build(part, spec).rows.withColumn("t", F.array_join("tids", ",")).fillna("-"), "gram", "coord", "col", "freq", "t")
    index = GramIndex.build(ref.filter("tid < 10"), spec).saved()
    assert index.stops.count() == 0
    index = index.append(ref.filter("tid >= 10 and tid < 20")).saved()
    assert same(index, ref.filter("tid < 20"))
    index = index.append(ref.filter("tid >= 20")).saved()
    assert same(index, ref)
    index = index.delete(ref.filter("tid < 20")).saved()
    assert same(index, ref.filter("tid >= 20")) and index.stops.count() == 0
    with pytest.raises(ValueError):
        GramIndex(index.rows, spec).append(ref)


def test_bound_order_gives_the_answers_of_all_candidates(store, inputs):
    for k in (1, 3):
        own = L.Store(store.ref, store.weights, store.tuples, store.spec.but(k=k), store.index)
        assert rows(L.score_lookup(inputs, own), "input_id", "rnk", "tid", "similarity") == rows(L.score_lookup(inputs, own, ordered=False), "input_id", "rnk", "tid", "similarity")


def test_scan_in_blocks(store, inputs, monkeypatch):
    want = rows(L.scan_lookup(inputs, store), "input_id", "tid", "similarity")
    monkeypatch.setattr(L, "BROADCAST_ROWS", 20)
    assert rows(L.scan_lookup(inputs, store), "input_id", "tid", "similarity") == want


def test_measures(store, inputs):
    from refmatch.operators.evaluate import normalized_elapsed

    got = normalized_elapsed(inputs, store)
    assert got["normalized"] > 0 and got["build_normalized"] > 0 and got["break_even"] >= 1


def test_order_and_early_stop_apart(spark, store):
    """Without early stop, or with probes as the tuple has them and the safe bound, the answers are those of the scored lookup."""
    inputs = C.inputs_of(R.docref(spark, DATA), "D2", 20)
    want = rows(L.score_lookup(inputs, store), "input_id", "similarity")
    assert rows(L.early_stop_lookup(inputs, store, early=False), "input_id", "similarity") == want
    p = L.probes(store.inputs(inputs), store.spec.but(order="as_is"))
    in_order = p.groupBy("input_id").agg(F.array_sort(F.collect_list(F.struct("rnk", "col"))).alias("r")).filter("not forall(sequence(1, size(r) - 1), i -> element_at(r, i).col <= element_at(r, i + 1).col)")
    assert in_order.isEmpty()


def _sound(word):
    codes = {c: d for d, letters in enumerate(("bfpv", "cgjkqsxz", "dt", "l", "mn", "r"), start=1) for c in letters}
    out, last = word[0].upper(), codes.get(word[0], 0)
    for c in word[1:]:
        if c in "hw":
            continue
        if codes.get(c, 0) not in (0, last):
            out += str(codes[c])
        last = codes.get(c, 0)
    return (out + "000")[:4]


def test_sound_codes(spark):
    """The phonetic ablation against sound codes worked out word by word."""
    ref = C.docref(spark, DATA)
    clean = {r.tid: r.a1.split(" ")[0] for r in ref.collect()}
    dirty = {r.input_id: r.a1.split(" ")[0] for r in C.inputs_of(ref, "D2", only=1).collect()}
    both = [(a.lower(), clean[i].lower()) for i, a in dirty.items() if a.lower() != clean[i].lower()]
    both = [(a, b) for a, b in both if (a[:1] + b[:1]).isalpha()]
    got = C.QUERIES["soundex_share"](spark, DATA).first()
    assert got["n"] == len(both) and got["same_sound"] == pytest.approx(sum(_sound(a) == _sound(b) for a, b in both) / len(both), abs=1e-6)


def test_strategies_together_equal_each_alone(spark):
    from refmatch.operators.evaluate import seed_accuracy
    from refmatch.operators.strategies import strategy_accuracy
    from refmatch.spec import STRATEGIES
    from refmatch.storage import written

    ref = R.docref(spark, DATA)
    spec = MatchSpec(stop_gram=5)
    inputs = written(C.inputs_of(ref, "D2").withColumn("profile", F.lit("d2")), "both")
    got = {r["strategy"]: r["accuracy"] for r in strategy_accuracy(ref, inputs, STRATEGIES, spec).collect()}
    assert set(got) == {n for n, _ in STRATEGIES}
    for name, changes in (x for x in STRATEGIES if x[0] in ("q3", "qt0")):
        alone = seed_accuracy(L.score_lookup(inputs, L.Store.build(ref, spec.but(**changes)).saved(), ordered=False), inputs).first()["accuracy"]
        assert got[name] == alone, name


def test_strategies_of_odd_tuples(spark):
    """Ties go to the least id, a similarity of 0 too; inputs without tokens or shared keys find nothing; giant and repeated words."""
    from refmatch.operators.evaluate import seed_accuracy
    from refmatch.operators.strategies import strategy_accuracy
    from refmatch.spec import STRATEGIES
    from refmatch.storage import written

    long = "x" * 5000
    tuples = [(1, "alpha beta", "rome", "de", None), (2, "alpha beta", "rome", "de", None), (3, "alpha gamma delta epsilon", "oslo", "fr", "7"), (4, long, None, "de", "é\U0001f600"), (5, None, None, None, None), (6, "beta", "rome", "", "00012")]
    ref = written(spark.createDataFrame(tuples, "tid long, a1 string, a2 string, a3 string, a4 string"), "odd")
    dirty = [(1, "alpha beta", "rome", "de", None, 1), (2, "alpha beta", "rome", "de", None, 2), (3, "alphagammadeltaepsilon", "oslo", "fr", "7", 3), (4, long + "y", None, "de", "é", 4), (5, None, None, None, None, 5), (6, "zzz", None, None, None, 6), (7, "alphagammadeltaepsilon", "", "", "", 3), (8, "beta alpha alpha", "rome", "fr", "7", 3)]
    inputs = written(spark.createDataFrame(dirty, "input_id long, a1 string, a2 string, a3 string, a4 string, seed_tid long").withColumn("profile", F.lit("p")), "dirty")
    for changes in ({"c_ins": 1.0}, {"stop_gram": 0}):
        spec = MatchSpec(**changes)
        got = {r["strategy"]: r["accuracy"] for r in strategy_accuracy(ref, inputs, STRATEGIES, spec).collect()}
        for name, strategy in (x for x in STRATEGIES if x[0] in ("q2", "qt0")):
            alone = seed_accuracy(L.score_lookup(inputs, L.Store.build(ref, spec.but(**strategy)).saved(), ordered=False), inputs).first()["accuracy"]
            assert got[name] == alone, (changes, name)


def test_cost_floor_is_none_too_high():
    import numpy as np
    import pyarrow as pa
    import random

    from refmatch.functions.kernel import pair_costs
    from refmatch.operators.strategies import Queries, Shard

    draw = random.Random(1)
    word = lambda: "".join(draw.choice("abcm0é\U0001f600") for _ in range(draw.randint(1, 9)))
    spec, kind = MatchSpec(h=1), pa.list_(pa.struct([("col", pa.int32()), ("pos", pa.int32()), ("token", pa.string()), ("w", pa.float64()), ("sig", pa.list_(pa.string()))]))
    tuples = lambda n: pa.array([[{"col": c, "pos": p, "token": t, "w": draw.random() * 5, "sig": [t[:4]]} for c in (1, 2, 3, 4) for p, t in enumerate(dict.fromkeys(word() for _ in range(draw.randint(c == 1, 4))))] for _ in range(n)], kind)
    u, v = tuples(60), tuples(200)
    weight = [sum(t["w"] for t in x) for x in u.to_pylist()]
    q = Queries(pa.table({"no": range(60), "seed_tid": range(60), "w_u": weight, "tokens": u}), v.slice(0, 60), set(), [3], spec)
    shard = Shard(pa.table({"id": range(200), "tokens": v}), q)
    floor = np.concatenate([shard.cost_floor(columns) for *_, columns in q.blocks])
    exact = pair_costs(u.take(pa.array(np.repeat(np.arange(60), 200))), v.take(pa.array(np.tile(np.arange(200), 60))), spec).reshape(60, 200)
    assert (floor <= exact + 1e-4).all() and floor.mean() > exact.mean() / 3


def test_accuracy_matrix_is_one_pass(spark):
    """Seven strategies under three profiles were 21 lookups in one plan of hundreds of exchanges."""
    got = C.QUERIES["accuracy_matrix"](spark, DATA)
    assert got._jdf.queryExecution().executedPlan().toString().count("MapInArrow") <= 1
    assert got.count() == 7


def test_accuracy_matrix_of_nothing(spark, tmp_path):
    spark.read.parquet(f"{DATA}/documents.parquet").filter("false").write.parquet(f"{tmp_path}/documents.parquet")
    got = C.QUERIES["accuracy_matrix"](spark, str(tmp_path)).collect()
    assert len(got) == 7 and all(r["d1"] is None for r in got)
