"""Hand-computed values on the toy relation, and settings."""

import pytest
from pyspark.sql import functions as F

from refmatch.functions import kernel
from refmatch.functions import similarity as S
from refmatch.functions import text as X
from refmatch.operators import lookup as L
from refmatch.operators.gram_index import lists
from refmatch.operators.weights import TokenWeights
from refmatch.sources import relations as R
from refmatch.spec import MatchSpec, adjustment, signature_size

UNIT = MatchSpec(q=3, h=2, with_token=False, weights="unit", k=3)


def value(spark, column):
    return spark.range(1).select(column.alias("x")).first()["x"]


def test_edit_distance(spark):
    for a, b, want in (("company", "corporation", 7 / 11), ("beoing", "boeing", 1 / 3), ("boeing", "bon", 1 / 2), ("", "", 0)):
        assert value(spark, S.norm_edit(F.lit(a), F.lit(b))) == pytest.approx(want)


def test_grams(spark):
    assert value(spark, X.grams(F.lit("boeing"), 3)) == ["boe", "oei", "ein", "ing"]
    assert value(spark, X.grams(F.lit("bon"), 3)) == ["bon"]


def scan(spark, spec, similarity="transform", inputs=R.ORG_INPUTS):
    ref, _ = R.orgs(spark)
    u = spark.createDataFrame(inputs, "input_id long, a1 string, a2 string, a3 string, a4 string")
    rows = L.scan_lookup(u, L.Store.build(ref, spec, index=False), similarity).collect()
    return {(r["input_id"], r["tid"]): r["similarity"] for r in rows}, {r["input_id"]: r["tid"] for r in rows if r["rnk"] == 1}


def test_transform_similarity(spark):
    got, _ = scan(spark, UNIT)
    assert got[3, 1] == pytest.approx(1 - (1 / 3 + 7 / 11) / 5, abs=1e-8)
    assert got[3, 1] == pytest.approx(0.8061, abs=1e-4)
    assert got[3, 2] == pytest.approx(0.86)


def test_transposition_moves_the_match(spark):
    swapped = [(4, "Company Boeing", "Seattle", None, "98014")]
    off, first = scan(spark, UNIT, inputs=swapped)
    assert first[4] == 2 and off[4, 2] == pytest.approx(1 - (0.5 + 5 / 7 + 9 / 11) / 4)  # wa put in, company to bon, boeing to corporation
    on, first = scan(spark, UNIT.but(transposition="avg"), inputs=swapped)
    assert first[4] == 1 and on[4, 1] == pytest.approx(1 - (1 + 0.5 + 1 / 5) / 4)  # one swap, wa put in, a digit


def test_plain_edit_prefers_other_tuples(spark):
    got, first = scan(spark, UNIT, "edit_string")
    assert first[3] == 2 and got[3, 2] == pytest.approx(0.886, abs=1e-3) and got[3, 1] == pytest.approx(1 - 9 / 35)
    assert first[4] == 3 and got[4, 3] == pytest.approx(0.643, abs=1e-3)


SIGS = {"boeing": ["oei", "ing"], "company": ["com", "pan"], "bon": ["bon"], "corporation": ["orp", "ati"], "companions": ["com", "pan"], "seattle": ["sea", "ttl"], "wa": ["wa"], "98004": ["980", "004"], "98014": ["980", "014"], "98024": ["980", "024"], "beoing": ["eoi", "ing"]}
WEIGHTS = {"beoing": 0.5, "company": 0.25, "seattle": 1.0, "wa": 0.75, "98004": 2.0}


def toy_index(spark):
    ref, _ = R.orgs(spark)
    sig = spark.createDataFrame([(t, j + 1, g) for t, gs in SIGS.items() for j, g in enumerate(gs)], "token string, coord int, gram string")
    rows = X.token_table(ref, UNIT).join(sig, "token").select("gram", "coord", "col", F.col("id").alias("tid")).distinct()
    return lists(rows, 10_000)


def test_index_rows(spark):
    got = {(r["gram"], r["coord"], r["col"]): (r["freq"], r["tids"]) for r in toy_index(spark).collect()}
    assert len(got) == 14
    assert got["com", 1, 1] == (2, [1, 3]) and got["980", 1, 4] == (3, [1, 2, 3]) and got["014", 2, 4] == (1, [2]) and got["bon", 1, 1] == (1, [2])


def test_scores_and_early_stop(spark):
    index = {(r["gram"], r["coord"], r["col"]): r["tids"] for r in toy_index(spark).collect()}
    columns = {"beoing": 1, "company": 1, "seattle": 2, "wa": 3, "98004": 4}
    probes = sorted(((WEIGHTS[t] / len(SIGS[t]), columns[t], t, j + 1, g) for t in WEIGHTS for j, g in enumerate(SIGS[t])), key=lambda p: (-p[0], p[1:4]))
    score, seen, total, stopped = {}, 0.0, sum(WEIGHTS.values()), None
    for n, (w, col, _, j, g) in enumerate(probes, start=1):
        seen += w
        for t in index.get((g, j, col), []):
            score[t] = score.get(t, 0) + w
        best = sorted(score.values(), reverse=True) + [0, 0]
        test = value(spark, L.fetch_test(F.lit(float(best[0])), F.lit(float(best[1])), F.lit(seen), F.lit(total)))
        if n == 1:
            assert not test
        if stopped is None and test:
            bound = value(spark, L.outsider_bound(F.lit(float(best[1])), F.lit(0.0), F.lit(seen), F.lit(total), F.lit(0.0), F.lit(total), UNIT))
            stopped = n, bound * total, 1 - (1 / 3 * 0.5) / total
    assert score == {1: 4.25, 2: 2.75, 3: 3.0}
    assert stopped[0] == 2 and stopped[1] == pytest.approx(3.5) and stopped[2] == pytest.approx(0.963, abs=1e-3) and stopped[2] >= 3.5 / 4.5


def test_constants():
    assert adjustment(4) == 0.75
    assert adjustment(3, 6) == pytest.approx(2 / 3 * 5 / 6) and adjustment(3, 6, "safe") == pytest.approx(2 / 3 * 7 / 6)
    assert signature_size(0.5, 0.2) == 13
    assert 367_500 * 50 == 18_375_000 and 367_500 * 24 == 8_820_000


def test_settings_are_checked():
    for bad in ({"c_ins": 1.5}, {"h": 0, "with_token": False}, {"column_weights": (0.5, 0.5)}, {"column_weights": (0.5, 0.5, 0.5, 0.5)}):
        with pytest.raises(ValueError):
            MatchSpec(**bad)


@pytest.mark.parametrize("transposition", [None, "avg", "min", "max", 0.1])
def test_kernel_equals_native_fold(spark, transposition):
    ref = R.docref(spark, "/root/testdata/sf0.001")
    spec = MatchSpec(transposition=transposition)
    from refmatch.operators import dirty as D

    store = L.Store.build(ref, spec, index=False)
    u = store.inputs(D.inject_errors(D.sample_seeds(ref, 30), D.PROFILES["D1"], spec))
    v = store.tuples.select(F.col("id").alias("tid"), F.col("tokens").alias("v"))
    both = v.join(F.broadcast(u)).filter("(tid + input_id) % 5 = 0 or tid = input_id")
    a = {(r["input_id"], r["tid"]): r["cost"] for r in kernel.with_costs(both, spec).select("input_id", "tid", "cost").collect()}
    b = {(r["input_id"], r["tid"]): r["cost"] for r in S.with_similarity(both, spec).select("input_id", "tid", "cost").collect()}
    assert a.keys() == b.keys() and len(a) > 300
    assert all(a[k] == pytest.approx(b[k], abs=1e-9) for k in a)


def test_scale_and_equal_column_weights_change_nothing(spark):
    ref = R.docref(spark, "/root/testdata/sf0.001")
    from refmatch.operators import dirty as D

    inputs = D.inject_errors(D.sample_seeds(ref, 10), D.PROFILES["D2"], MatchSpec())
    a, b = (L.scan_lookup(inputs, L.Store.build(ref, MatchSpec(column_weights=w), index=False)).collect() for w in (None, (0.25,) * 4))
    plain = [sorted((r["input_id"], r["tid"], round(r["similarity"], 6)) for r in x) for x in (a, b)]
    assert plain[0] == plain[1]


def test_bounds_and_floor(spark):
    from refmatch.operators import dirty as D

    ref = R.docref(spark, "/root/testdata/sf0.001")
    spec = MatchSpec(with_token=False)
    store = L.Store.build(ref, spec, index=False)
    u = store.inputs(D.inject_errors(D.sample_seeds(ref, 40), D.PROFILES["D1"], spec))
    both = u.join(store.tuples.select(F.col("id").alias("tid"), F.col("tokens").alias("v")), F.col("input_id") == F.col("tid"))
    both = S.with_similarity(both, spec).withColumn("edit", S.token_edit_bound(F.col("u"), F.col("v"), F.col("w_u"), spec)).withColumn("floor", S.cheap_cost_floor(F.col("u"), F.col("v"), spec))
    for r in both.select("similarity", "edit", "cost", "floor").collect():
        assert 0 <= r["similarity"] <= 1 and r["edit"] >= r["similarity"] - 1e-9 and r["floor"] <= r["cost"] + 1e-9


def test_nulls_and_empty_tables(spark):
    names = "a1 string, a2 string, a3 string, a4 string"
    ref = spark.createDataFrame([(1, None, None, None, None), (2, "x y", "", None, "1")], f"tid long, {names}")
    inputs = spark.createDataFrame([(1, None, None, None, None), (2, "x", None, None, "1")], f"input_id long, {names}")
    store = L.Store.build(ref, MatchSpec())
    assert {r["input_id"]: r["tid"] for r in L.scan_lookup(inputs, store).collect()} == {1: 1, 2: 2}
    empty = ref.filter("false")
    assert L.score_lookup(inputs, L.Store.build(empty, MatchSpec())).count() == 0
    assert L.early_stop_lookup(inputs.filter("false"), store.saved()).count() == 0
    assert TokenWeights.build(empty, MatchSpec()).vocab.count() == 0
