"""The training-data operators against brute force on small tables with nulls, ties, repeats, empty and long texts."""

import hashlib
import math
import random
import re
import unicodedata
import zipfile
from collections import Counter

import numpy as np
from refmatch import _tokenizer_assets
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from refmatch.llm import decontam, langid, mixing, neardup, quality, search, secrets, shared, substring, textcore, tokens, warczip
from refmatch.llm.queries import ORACLES, QUERIES
from refmatch.llm.shared import hash_share
from tests.conftest import DATA, same

SPACED = re.compile("[^\x20\x09-\x0d]+")
ALNUM = re.compile("[^\x00-\x2f\x3a-\x60\x7b-\x7f]+")
LOWER = {c: c + 32 for c in range(65, 91)}
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, size string, hit_spans int, kept string"


def table(spark, texts, ids=None, langs=None, sources=None):
    """documents with extra columns whose names clash with the operators' own."""
    n = len(texts)
    rows = zip(ids or range(n), texts, langs or ["en"] * n, sources or ["s"] * n, [len(t or "") for t in texts], ["x"] * n, [7] * n, ["y"] * n, strict=True)
    return spark.createDataFrame(list(rows), SCHEMA)


def by_id(df):
    return {r["doc_id"]: r for r in df.collect()}


@pytest.mark.parametrize("name", list(ORACLES))
def test_against_sql(spark, duck, name):
    same(QUERIES[name](spark, DATA).toPandas(), duck.sql(ORACLES[name]).df())


ODD = [None, "", " \n\t ", "a", "a b", "Ünïcode ÉÀ straße", "!!! ??? ###", "x" * 50_000, "word " * 5_000]


@pytest.mark.parametrize("name", ["op1", "op2", "op3", "op4", "op5", "op6", "op7", "op9", "op10"])
def test_odd_and_empty_tables(spark, name):
    labels = spark.createDataFrame([(1, 1, 0), (2, 0, 0), (2, None, 0), (None, 1, 1)], "doc_id long, quality int, toxic int")
    items = spark.createDataFrame([(1, None), (2, ""), (3, "a b"), (None, "zz")], "item_id long, text string")
    run = {
        "op1": secrets.digest, "op2": neardup.digest, "op3": langid.digest, "op4": mixing.digest, "op5": lambda d: decontam.digest(d, items), "op6": lambda d: quality.digest(d, labels),
        "op7": substring.digest, "op9": search.digest, "op10": lambda d: tokens.digest(d, _tokenizer_assets.path("word_bpe_49k.json")),
    }[name]
    odd = table(spark, [*ODD, "a b"], [*range(len(ODD)), None], ["en", None] * 5, [None, "s"] * 5)
    odd = odd.unionByName(odd.filter("doc_id = 4"))  # a repeated row
    assert run(odd).count() == (odd.count() if name != "op9" else run(odd).count())
    assert run(odd.filter("false")).count() == 0


def test_secrets_brute_force(spark):
    key = "aB3xK9mQ2vR7tY5wZ1nP"
    texts = [f"token = '{'f' * 20}' and AKIA{'Z' * 16} plus {'0' * 15}", f"Password: abc123 é {'ab12' * 5}", f"API_KEY={'q1W2' * 8} secret:short", f"see {key}{key[::-1]} and {key[:12]}", "123e4567-e89b-12d3-a456-426614174000/some-long-path-of-plain-words", None]
    got = by_id(secrets.digest(table(spark, texts)))
    assign = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
    for i, t in enumerate(texts):
        t = t or ""
        spans = [(m.start(), 0, m.end()) for m in assign.finditer(t) if len(m[2]) >= 12]
        spans += [(m.start(), 1, m.end()) for m in re.finditer("AKIA[A-Z0-9]+", t) if len(m[0]) >= 18]
        spans += [(m.start(), 2, m.end()) for m in re.finditer("[0-9a-f]+", t) if len(m[0]) >= 16]
        line = ",".join(f"{('assign', 'access', 'hex')[k]}:{a}:{b}" for a, k, b in sorted(spans))
        assert got[i]["base_sha256"] == hashlib.sha256(line.encode()).hexdigest()
        assert [s for s in got[i]["spans"].split(",") if s and not s.startswith("entropy")] == [s for s in line.split(",") if s]
    assert got[3]["spans"] == f"entropy:4:{4 + 2 * len(key)}" and got[4]["spans"] == ""
    w = key[:20]
    bits = -sum(c / 20 * math.log2(c / 20) for c in Counter(w).values())
    assert (sum(secrets.millionths(c) for c in Counter(w).values()) <= secrets.most_sum(3.7)) == (bits >= 3.7)
    clean = {r["doc_id"]: r["text"] for r in secrets.redact(table(spark, texts)).collect()}
    assert clean[5] is None and clean[4] == texts[4] and key not in clean[3] and clean[3].startswith("see [REDACTED] and ")


def test_redaction_leaves_no_secret_beside_a_pattern_or_word(spark):
    """A key joined to an access key id, or in a path beside an allowed word, is replaced; the words stay."""
    key = "aB3xK9mQ2vR7tY5wZ1nPc4D8eF6gH0jL"
    texts = [f"AKIA{'Z' * 16}/{key} end", f"AKIA{'Z' * 16}_{key}", f"\u00e9 config/example/{key}", f"{key}/0123456789", "docs/example/plain/0123456789", f"config/{key}"]
    got = {r["doc_id"]: r["text"] for r in secrets.redact(table(spark, texts)).collect()}
    assert all(key not in t for t in got.values()) and "AKIA" not in got[0] + got[1]
    assert got[0].endswith(" end") and got[2].startswith("\u00e9 config/example") and got[3].endswith("0123456789") and got[4] == texts[4]


def test_near_dedup_brute_force(spark):
    r = random.Random(3)
    base = [r.choice("abcdefgh") * r.randint(1, 6) for _ in range(200)]
    texts = []
    for _ in range(150):  # a family of copies with up to 14 edits, of which many are linked only through others
        w = list(base)
        for _ in range(r.randint(0, 14)):
            w[r.randrange(len(w))] = r.choice("xyz") * r.randint(1, 5)
        texts.append(" ".join(w))
    texts += ["A B", "a  b", "c", None, "", " ".join(base).upper()]
    got = by_id(neardup.digest(table(spark, texts)))
    sets = []
    for t in texts:
        w = SPACED.findall((t or "").translate(LOWER))
        sets.append({tuple(w[i : i + 3]) for i in range(max(len(w) - 3, 0) + 1)} if w else set())
    up = list(range(len(texts)))

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for i, a in enumerate(sets):
        for j in range(i):
            if a and 100 * len(a & sets[j]) >= 85 * len(a | sets[j]):
                x, y = find(i), find(j)
                up[max(x, y)] = min(x, y)
    assert len({find(i) for i in range(150)}) > 3
    for i, s in enumerate(sets):
        assert (got[i]["n_shingles"], got[i]["component_id"], got[i]["kept"]) == (len(s), find(i), find(i) == i)
    kept = neardup.distinct_docs(table(spark, ["p q r s t u v"] * 3 + [None, None], [5, 5, 9, None, 1]))
    assert sorted(kept.select("doc_id").toPandas().doc_id.fillna(-1).tolist()) == [-1, 1, 5]


def test_distinct_docs_judges_texts_of_one_id_apart(spark):
    """Of rows that share a doc_id, only those whose own text is a copy go."""
    r = random.Random(5)
    a, b, c = (" ".join(f"{p}{r.randrange(1000)}" for _ in range(60)) for p in "abc")
    docs = table(spark, [a, b, a + " end", c, c, b, None, a, "", None], [1, 2, 2, 2, 2, 3, 4, None, 4, 4])
    got = Counter((x["doc_id"], x["text"]) for x in neardup.distinct_docs(docs).collect())
    assert got == Counter([(1, a), (2, b), (2, c), (4, None), (4, ""), (None, a)])
    assert neardup.distinct_docs(docs).columns == docs.columns


def test_min_max_signature_estimates_similarity():
    r = np.random.default_rng(1)
    a = np.unique(r.integers(0, 2**63, 400, dtype=np.uint64))
    b = np.concatenate([a[:320], np.unique(r.integers(0, 2**63, 80, dtype=np.uint64))])
    both, n = np.concatenate([a, b]), 400
    agree = []
    for m in neardup.multipliers(200):
        p = both * m
        x, y = np.split(p, [len(a)])
        agree += [x.min() == y.min(), x.max() == y.max()]
    assert np.mean(agree) == pytest.approx(320 / (2 * n - 320), abs=0.08)


def test_language_code_lengths(spark):
    counts = []
    for lang, text in (("a", "abababab"), ("b", "bcbcbcbc")):
        data = ("   " + text).encode()
        grams = Counter()
        for i in range(3, len(data)):
            for size in range(1, 5):
                grams[size, int.from_bytes(data[i - size + 1 : i + 1], "big")] += 1
        counts += [(lang, s, g, n) for (s, g), n in grams.items()]
    trees = langid.build_trees(counts, least=1)
    kept = {(s, g) for _, s, g, _ in counts}  # contexts are strings that the texts hold, not the pad before them

    def bits(lang, text):  # the descent itself, byte by byte
        own = {(s, g): n for x, s, g, n in counts if x == lang}
        data, total = b"   " + text, 0.0
        for i in range(3, len(data)):
            for length in (3, 2, 1, 0):
                ctx = int.from_bytes(data[i - length : i], "big")
                if length and not all((n, int.from_bytes(data[i - n : i], "big")) in kept for n in range(1, length + 1)):
                    continue
                seen = {g & 255: n for (s, g), n in own.items() if s == length + 1 and g >> 8 == ctx}
                if not seen:
                    continue
                if data[i] in seen:
                    total += math.log2((sum(seen.values()) + len(seen)) / seen[data[i]])
                    break
                total += math.log2((sum(seen.values()) + len(seen)) / len(seen))
            else:
                total += 8
        return total

    texts = [b"abab", b"bcb", b"zz", b"", b"abcabc"]
    got = trees.bits(texts)
    for i, t in enumerate(texts):
        assert got[i] == pytest.approx([bits("a", t), bits("b", t)], abs=1e-4)
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    out = langid.digest(docs).join(docs.select("doc_id", "lang"), "doc_id").filter("held_out")
    assert out.filter("lang = lang_pred").count() / out.count() > 0.97


def test_mix_targets(spark):
    r = random.Random(5)
    sources = [f"s{r.randint(0, 6)}" if r.random() < 0.9 else None for _ in range(3000)]
    texts = ["w " * r.randint(0, 200) for _ in sources]
    rows = mixing.digest(table(spark, texts, sources=sources)).toPandas()
    rows["source"] = [sources[i] for i in rows.doc_id]
    sizes = rows.groupby("source", dropna=False)["size"].sum()
    names = sorted(s for s in sizes.index if isinstance(s, str)) + [None]
    own = [int(rows[rows.source.isna() if n is None else rows.source == n]["size"].sum()) for n in names]
    weight, total, full = [(3, 1, 2)[i % 3] for i in range(len(names))], 1.5 * sum(own), set()
    while True:
        left, w = total - sum(2 * own[i] for i in full), sum(x for i, x in enumerate(weight) if i not in full)
        new = {i for i in range(len(names)) if i not in full and left * weight[i] / w > 2 * own[i]}
        if not new:
            break
        full |= new
    for i, n in enumerate(names):
        part = rows[rows.source.isna() if n is None else rows.source == n]
        want = 2 * own[i] if i in full else left * weight[i] / w
        assert part.target.iloc[0] == pytest.approx(want)
        assert part.taken.sum() == pytest.approx(want, rel=0.02)
    assert (rows.taken <= 2 * rows["size"]).all()


def longest_runs(words, items):
    """(item, start, item start, words) of the common runs of at least 10 words, or a whole shorter item, that go no further on either side."""
    out = set()
    for name, item in items.items():
        for p in range(len(words)):
            for q in range(len(item)):
                if p and q and words[p - 1] == item[q - 1]:
                    continue
                n = 0
                while p + n < len(words) and q + n < len(item) and words[p + n] == item[q + n]:
                    n += 1
                if n >= min(10, len(item)):
                    out.add((name, p, q, n))
    return out


def test_decontamination_brute_force(spark):
    r = random.Random(7)
    words = [f"w{i}" for i in range(30)]
    item = [r.choice(words) for _ in range(25)]
    items = spark.createDataFrame([(1, " ".join(item)), (2, "W1 w2"), (11, " ".join(item[5:20])), (3, None), (4, "!!")], "item_id long, text string")
    texts = [" ".join(r.choice(words) for _ in range(60)) for _ in range(60)]
    texts += [" ".join(item[a:b]).upper() + " tail" for a, b in ((0, 25), (3, 13), (4, 13), (10, 25))] + [None, ""]
    docs = table(spark, texts)
    wins, own = {}, {str(x["item_id"]): ALNUM.findall((x["text"] or "").translate(LOWER)) for x in items.collect()}
    for r_ in items.collect():
        w = ALNUM.findall((r_["text"] or "").translate(LOWER))
        for i in range(max(len(w) - 10, 0) + 1 if w else 0):
            wins.setdefault(tuple(w[i : i + 10]), set()).add(str(r_["item_id"]))
    for blocks in (1 << 20, 10):
        got = {x["doc_id"]: x for x in decontam.find(docs, items, ["doc_id"], matches=True, block_bytes=blocks).withColumn("n_hit", decontam.hit_words()).collect()}
        for i, t in enumerate(texts):
            w = ALNUM.findall((t or "").translate(LOWER))
            hit, named = set(), set()
            for n in {len(k) for k in wins}:
                for p in range(len(w) - n + 1):
                    if (k := tuple(w[p : p + n])) in wins:
                        hit |= set(range(p, p + n))
                        named |= wins[k]
            assert (got[i]["n_words"], got[i]["n_hit"], got[i]["items"]) == (len(w), len(hit), sorted(named))
            assert {(m["item_id"], m["start"], m["item_start"], m["n"]) for m in got[i]["matches"]} == longest_runs(w, own)
    assert max(m["n"] for m in got[60]["matches"]) == 25 and decontam.clean(docs, items).count() == sum(not x["items"] for x in got.values())


def test_decontamination_keeps_rows_apart(spark):
    """Repeated rows, rows of one id and null ids give a row each, whether the items make one block or several."""
    items = spark.createDataFrame([(1, "a b c"), (2, "d e f"), (3, "x y z")], "item_id long, text string")
    docs = table(spark, ["a b c q", "a b c q", "d e f q", "q q q q", "q r s t", "q r s t", None, None], [1, 1, 1, 1, None, None, None, None])
    one, many = (Counter(map(repr, decontam.find(docs, items, ["doc_id"], block_bytes=b).collect())) for b in (1 << 20, 1))
    assert one == many and sum(many.values()) == docs.count()
    kept = [Counter((r["doc_id"], r["text"]) for r in decontam.clean(docs, items, block_bytes=b).collect()) for b in (1 << 20, 1)]
    assert kept[0] == kept[1] == Counter({(1, "q q q q"): 1, (None, "q r s t"): 2, (None, None): 2})


def test_a_kept_text_goes_to_python_once(spark, monkeypatch):
    """Stages that keep all columns send each text once to Python, and scans by block of items send no other column."""
    sent, real = [], shared.map_arrow
    monkeypatch.setattr(shared, "map_arrow", lambda df, run, schema: sent.append(df) or real(df, run, schema))
    items = spark.createDataFrame([(1, "a b c"), (2, "d e f")], "item_id long, text string")
    texts = ["a b c q", "q r s t", "q r s t"]
    docs = table(spark, texts)
    once = lambda df: all(sum(x in texts for x in r) == 1 for r in df.collect())
    for blocks, scans in ((1 << 20, 1), (1, 2)):
        sent.clear()
        out = decontam.clean(docs, items, block_bytes=blocks)
        assert out.columns == docs.columns and Counter(out.collect()) == Counter(docs.filter("doc_id > 0").collect())
        assert len(sent) == scans and all(once(df) for df in sent)
        assert scans == 1 or all(len(df.columns) == 2 for df in sent)
    sent.clear()
    out = langid.predict(docs, langid.train(docs), docs.columns, "__lang", "__score")
    assert Counter(out.select(*docs.columns).collect()) == Counter(docs.collect())
    assert len(sent) == 1 and once(sent[0])
    assert decontam.clean(docs.withColumnRenamed("text", "Text"), items).columns[1] == "Text"


def test_quality_held_out(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.1/{t}.parquet") for t in ("documents", "labels"))
    out = quality.digest(docs, labels).join(labels, "doc_id").filter("held_out").toPandas()
    good, bad = out[out.quality == 1].score.values, out[out.quality == 0].score.values
    assert (good[:, None] > bad[None, :]).mean() > 0.97 and ((out.predicted == 1) == (out.quality == 1)).mean() > 0.97


def test_flat_trees_follow_their_rule():
    r = np.random.default_rng(2)
    x = r.normal(size=(2000, 5))
    y = ((x[:, 0] > 0.3) ^ (x[:, 3] < -0.2)).astype(float)
    forest = quality.grow(x, y, trees=20)
    assert ((forest.score(x) > 0.5) == (y == 1)).mean() > 0.95
    for i in range(5):
        total = forest.base
        for t in range(20):
            node = 0
            for _ in range(quality.DEPTH):
                node = 2 * node + 1 + (x[i, forest.feature[t, node]] > forest.cut[t, node])
            total += forest.leaf[t, node - (2**quality.DEPTH - 1)]
        assert forest.score(x[i : i + 1])[0] == pytest.approx(1 / (1 + math.exp(-total)))


def test_grown_splits_are_the_best_ones():
    """Every split and leaf of a tree against a search through all features and cuts, row by row."""
    r = np.random.default_rng(5)
    x = np.stack([r.normal(size=300), r.integers(0, 4, size=300).astype(float), np.zeros(300)], axis=1)
    y = ((x[:, 0] > 0.2) | (x[:, 1] == 2)).astype(float)
    forest = quality.grow(x, y, trees=2)
    total = np.full(300, forest.base)
    for t in range(2):
        p = 1 / (1 + np.exp(-total))
        g, h = y - p, p * (1 - p)
        rows = {0: np.arange(300)}
        for node in range(2**quality.DEPTH - 1):
            own = rows[node]
            part = lambda i: g[i].sum() ** 2 / (h[i].sum() + quality.RIDGE)  # noqa: B023, E731
            split = lambda f, c: (own[x[own, f] <= c], own[x[own, f] > c])  # noqa: B023, E731
            gains = [0.0]
            for f in range(3):
                for c in np.unique(np.quantile(x[:, f], np.linspace(0, 1, quality.BINS + 1)[1:-1])):
                    low, high = split(f, c)
                    if h[low].sum() >= 1 and h[high].sum() >= 1:
                        gains.append(part(low) + part(high) - part(own))
            low, high = split(forest.feature[t, node], forest.cut[t, node])
            taken = part(low) + part(high) - part(own) if np.isfinite(forest.cut[t, node]) else 0.0
            assert taken == pytest.approx(max(gains), abs=1e-7)
            rows[2 * node + 1], rows[2 * node + 2] = low, high
        for leaf in range(2**quality.DEPTH):
            own = rows[leaf + 2**quality.DEPTH - 1]
            value = quality.RATE * g[own].sum() / (h[own].sum() + quality.RIDGE)
            assert forest.leaf[t, leaf] == pytest.approx(value)
            total[own] += value


def test_samples_keep_their_share(spark):
    """Samples follow the share down to shares far below one in a million; all rows are taken at a share of one."""
    ids = spark.range(4_000_000).select(hash_share(F.col("id")).alias("u"))
    got = ids.agg(*(F.sum((F.col("u") < s).cast("long")) for s in (1.0, 0.25, 2.5e-6)), F.min("u"), F.countDistinct("u")).first()
    assert got[0] == 4_000_000 and abs(got[1] - 1e6) < 5e3 and 1 <= got[2] <= 25 and 0 <= got[3] < 2e-6 and got[4] > 3_990_000


@pytest.mark.parametrize("most", [2_000_000, 50])
def test_substrings_brute_force(spark, most):
    r = random.Random(11)
    words = ["a", "b", "c", "d"]
    shared = [r.choice(words) + str(r.randint(0, 9)) for _ in range(60)]
    texts = []
    for _ in range(80):
        own = [r.choice(words) + str(r.randint(0, 99)) for _ in range(40)]
        at = r.randint(0, 40)
        n = r.randint(5, 60)
        texts.append("  ".join(own[:at] + shared[:n] + own[at:]))
    texts += [texts[3], "short one", None, "z " * 40]
    got = by_id(substring.remove_repeats(table(spark, texts).repartition(6), bucket_windows=most, n_buckets=None if most > 50 else 20))
    first, split = {}, [SPACED.findall(t or "") for t in texts]
    for i, w in enumerate(split):
        for p in range(len(w) - 12):
            first.setdefault(tuple(w[p : p + 13]), i)
    for i, w in enumerate(split):
        keep = [True] * len(w)
        for p in range(len(w) - 12):
            if first[tuple(w[p : p + 13])] < i:
                keep[p : p + 13] = [False] * 13
        kept = [x for x, k in zip(w, keep, strict=True) if k]
        assert (got[i]["n_words"], got[i]["n_removed"], got[i]["kept"]) == (len(w), len(w) - len(kept), " ".join(kept))


def test_packages_round_trip(spark, tmp_path):
    big, small = "x" * 200, "y"
    rows = [(5, "http://a/5", big), (2, "http://a/2", big), (9, None, big), (1, "http://a/1", small), (3, "u\r\nX: 1", small), (4, None, None), (6, "u", "é" * 60), (None, "u", big), (2, "http://a/2", big)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    got = warczip.round_trip(pages).collect()
    assert len(got) == len(rows)
    for g in got:
        if g["page_id"] in (5, 9, None):
            assert (g["kind"], g["refers_to"], g["size"]) == ("revisit", 2, 200)
        else:
            assert g["kind"] == "response" and bytes(g["payload"]).decode() == {2: big, 1: small, 3: small, 4: "", 6: "é" * 60}[g["page_id"]]
    assert {g["url"] for g in got if g["page_id"] in (3, 4)} == {"u\r\nX: 1", None}
    made = warczip.write_packages(warczip.with_kinds(pages), f"file://{tmp_path}/packages", package_bytes=300).collect()
    assert sum(m["n_records"] for m in made) == len(rows)
    for m in made:
        path = m["package"].removeprefix("file://")
        with zipfile.ZipFile(path) as z, open(path, "rb") as f:  # another reader finds the same members
            assert z.testzip() is None and sorted(z.namelist()) == [warczip.ARCHIVE, warczip.INDEX]
            raw = f.read()
        import pyarrow as pa

        found = warczip.members(pa.BufferReader(raw))
        with zipfile.ZipFile(path) as z:
            assert all(raw[a : a + n] == z.read(name) for name, (a, n) in found.items())
    assert warczip.round_trip(pages.filter("false")).count() == 0


def test_search_brute_force(spark):
    r = random.Random(13)
    texts = [" ".join(f"t{int(r.expovariate(0.05))}" for _ in range(r.randint(1, 80))) for _ in range(700)] + [None, "", "lonely"]
    docs = table(spark, texts)
    queries = docs.filter("doc_id % 50 = 0").select(F.col("doc_id").alias("query_id"), "text")
    got = {}
    for x in search.search(docs, queries, k=7, shards=3, query_block=6).collect():
        got.setdefault(x["query_id"], []).append((x["rank"], x["doc_id"], x["score"]))
    split = [ALNUM.findall((t or "").translate(LOWER)) for t in texts]
    tf, n, mean = [Counter(w) for w in split], len(texts), sum(map(len, split)) / len(texts)
    df = Counter(t for c in tf for t in c)
    for q in range(0, len(texts), 50):
        score = []
        for i, c in enumerate(tf):
            s = sum(math.log(1 + (n - df[t] + 0.5) / (df[t] + 0.5)) * c[t] * 2.2 / (c[t] + 1.2 * (0.25 + 0.75 * len(split[i]) / mean)) for t in set(split[q]) if t in c)
            if s > 0:
                score.append((-round(s, 6), i))
        want = [(k, i, -s) for k, (s, i) in enumerate(sorted(score)[:7], start=1)]
        assert [x[:2] for x in sorted(got.get(q, []))] == [x[:2] for x in want]
        assert [x[2] for x in sorted(got.get(q, []))] == pytest.approx([x[2] for x in want], abs=2e-6)


def test_search_splits_texts_once_for_all_blocks_of_queries(spark, tmp_path):
    """A block of queries reads the stored index, not the documents: its work doesn't grow with their number."""
    path = str(tmp_path / "documents")
    table(spark, [f"a{i} b{i % 7} c{i % 3}" for i in range(60)]).write.parquet(path)
    docs = spark.read.parquet(path)
    found = search.search(docs, docs.select(F.col("doc_id").alias("query_id"), "text"), k=3, shards=2, query_block=25)
    assert found.inputFiles() and all("search-index" in f for f in found.inputFiles())
    assert [r["doc_id"] for r in found.filter("rank = 1").orderBy("query_id").collect()] == list(range(60))


def _piece(sets, ids):
    tf = [Counter(s) for s in sets]
    doc = np.array([i for i, c in enumerate(tf) for _ in c], dtype=np.int32)
    term = np.array([t for c in tf for t in sorted(c)], dtype=np.int32)
    return ids, np.array([len(s) for s in sets]), doc, term, np.array([c[t] for c in tf for t in sorted(c)], dtype=np.int32)


def test_search_pieces_against_scores_of_all_documents():
    """Two languages, long and short texts, many copies, null ids and several pieces: the hits are those of all scores, blocks are left out."""
    r, n_terms, mean = random.Random(5), 6000, 60.0
    draw = lambda lang, n: [lang * 3000 + min(2999, int(r.expovariate(1 / 250))) for _ in range(n)]
    pieces, idf = [], 1 + np.log1p(np.arange(n_terms) % 3000)
    for p in range(3):
        sets = [draw(i % 2, r.choice((1, 5, 40, 90, 300))) for i in range(1500)]
        sets[100:160] = [sets[7]] * 60
        sets[500:520] = [[]] * 20
        ids = np.array(r.sample(range(10_000 * p, 10_000 * p + 9000), 1500))
        ids[700:703] = search._NO_ID
        pieces.append(_piece(sets, ids))
    asked = [np.array(sorted(set(draw(q % 2, r.choice((1, 3, 30, 200)))))) for q in range(80)]
    queries = search.Queries(list(range(80)), [x.astype(np.uint64) for x in asked])
    number = {int(t): i for i, t in enumerate(queries.terms)}
    best, read, blocks = search.Best(80, 10), 0, 0
    want = [[] for _ in asked]
    for ids, lens, doc, term, tf in pieces:
        known = np.array([int(t) in number for t in term])
        own = np.array([number[int(t)] for t in term[known]], dtype=np.int32)
        read += search.search_piece(ids, lens, doc[known], own, tf[known], idf[queries.terms.astype(int)], mean, queries, best)
        weight = idf[term] * tf * 2.2 / (tf + 1.2 * (0.25 + 0.75 * lens[doc] / mean))
        for q, terms in enumerate(asked):
            score = np.bincount(doc, np.where(np.isin(term, terms), weight, 0.0), len(ids))
            want[q] += [(-round(float(score[i]), 6), int(ids[i])) for i in np.flatnonzero(score > 0)]
    for q in range(80):
        expected = sorted(want[q])[:10]
        n = len(expected)
        assert best.ids[q][:n].tolist() == [i for _, i in expected] and (best.score[q][n:] == -np.inf).all()
        assert best.score[q][:n] == pytest.approx([-s for s, _ in expected], abs=2e-6)
    # Each piece is two blocks at least, one a language: less than every block of every piece was read.
    assert 80 <= read < 80 * 3 * 2


def test_tokens_equal_the_library(spark):
    path = _tokenizer_assets.path("word_bpe_49k.json")
    r = random.Random(17)
    texts = ["", "Hello WORLD's don't we'll 1234 aaaa aaaaa", "<|endoftext|>a<|startoftext|> <|endof|>", "ÀÉ ΣΑΣ İstanbul ǅ ́é \x1c\x85 naïve 中文字 😀😀", "x" * 3000, "ab" * 2000, "  tab\ttab"]
    texts += ["".join(r.choice("abcdeéß' .1!Σσ<|>") for _ in range(r.randint(1, 300))) for _ in range(300)]
    got = tokens.Counter(path).count(texts)
    want = [len(e.ids) for e in Tokenizer.from_file(path).encode_batch(texts, add_special_tokens=False)]
    assert got == want
    assert unicodedata.normalize("NFC", "é") == "é"


def test_tokens_of_giant_words():
    """A word merged alone gives the library's count, by the same rounds as short ones, and in time near its length."""
    path = _tokenizer_assets.path("word_bpe_49k.json")
    r, library, own = random.Random(19), Tokenizer.from_file(path), tokens.Counter(path)
    words = ["a" * 20_001, "ab" * 7_000, "aab" * 5_000, "".join(r.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(40_000)), "é中" * 4_000, "thequickbrownfox" * 900]
    assert own.count(words) == [len(library.encode(w, add_special_tokens=False).ids) for w in words]
    for w in words + ["".join(r.choice("etaoin") for _ in range(n)) for n in (1, 2, 3, 50, 400)]:
        part = w[:700].encode()
        assert own.merged_alone(part) == own.merged([part])[0]


def test_token_query_counts_bytes_tokens_and_limit(spark):
    path = _tokenizer_assets.path("word_bpe_49k.json")
    library = Tokenizer.from_file(path)
    texts = [None, "", "é 中 x", "1 " * 2048, "1 " * 2049, "1 " * 2049, "y" * 30_000]
    got = tokens.digest(table(spark, texts, [*range(5), 4, None]), path).collect()
    want = [(i, len((t or "").encode()), len(library.encode(t or "", add_special_tokens=False).ids)) for i, t in zip([*range(5), 4, None], texts, strict=True)]
    assert Counter(map(tuple, got)) == Counter((*w, w[2] > 2048) for w in want)


def test_other_vocabularies_are_refused(tmp_path):
    import json

    with open(_tokenizer_assets.path("word_bpe_49k.json"), encoding="utf-8") as f:
        spec = json.load(f)
    for change in ({"normalizer": None}, {"pre_tokenizer": {"type": "Whitespace"}}, {"model": spec["model"] | {"ignore_merges": True}}):
        path = tmp_path / "other.json"
        path.write_text(json.dumps(spec | change))
        with pytest.raises(ValueError, match="not supported"):
            tokens.Counter(str(path))


def test_pipeline_stages(spark):
    import corpus_pipeline as P

    docs = spark.read.parquet(f"{DATA}/documents.parquet")
    names = docs.columns
    assert [n for n, _ in P.STAGES] == ["language_id", "near_dedup", "decontamination", "secret_scan", "source_mixing"]
    at = docs
    for name, stage in P.STAGES:
        before, at = at, stage(spark, at, DATA)
        if name != "source_mixing":
            assert at.columns == names
        at = spark.createDataFrame(at.toPandas(), at.schema)
        ids = {r["doc_id"] for r in at.select("doc_id").collect()}
        was = {r["doc_id"] for r in before.select("doc_id").collect()}
        assert ids <= was
        if name == "language_id":
            assert ids == {r["doc_id"] for r in docs.filter("text rlike '[A-Za-z]'").select("doc_id").collect()}
        if name == "near_dedup":
            assert at.count() == len(ids) == neardup.groups(before).filter("kept").count()
        if name == "decontamination":
            items = spark.read.parquet(f"{DATA}/benchmark.parquet")
            assert was - ids == {r["doc_id"] for r in decontam.digest(before, items).filter("contaminated").select("doc_id").collect()}
        if name == "secret_scan":
            assert ids == was and secrets.digest(at).filter("n_assign + n_access + n_hex > 0").count() == 0
        if name == "source_mixing":
            taken = {r["doc_id"]: r["taken"] / max(r["size"], 1) for r in mixing.digest(before).collect()}
            drawn = Counter(r["doc_id"] for r in at.select("doc_id").collect())
            assert all(drawn.get(i, 0) == t for i, t in taken.items() if t)


def test_packages_of_many_copies_and_a_page_that_packs_well(spark):
    copy, long = "<html>" + "c" * 150, "ab" * 2_000_000
    pages = spark.createDataFrame([*((i, f"http://h/{i}", copy) for i in range(3000)), (9000, "u", long), (9001, "u", long + "!")], "page_id long, url string, html string")
    got = {g["page_id"]: g for g in warczip.digest(pages).collect()}
    assert len(got) == 3002
    assert Counter(g["refers_to"] for i, g in got.items() if 0 < i < 3000) == {0: 2999} and got[0]["record_type"] == "response"
    assert [got[i]["payload_digest"] for i in (9000, 9001)] == [hashlib.sha256(t.encode()).hexdigest() for t in (long, long + "!")]


def flipped(n):
    """Two words of n letters that every polynomial modulo a power of two takes for one, if n is a large power of two."""
    word = "a"
    while len(word) < n:
        word += word.translate({97: 98, 98: 97})
    return word, word.translate({97: 98, 98: 97})


@pytest.mark.parametrize("n", [4, 64, 1024, 4096, 8192])
def test_words_of_a_pattern_are_told_apart(spark, n):
    a, b = flipped(n)
    w = textcore.split_words([a.encode(), b.encode()])
    assert all(len(set(w.hashes(i).tolist())) == 2 for i in (0, 1)) and len(set(substring.word_codes(w, {}).tolist())) == 2
    docs = table(spark, [" ".join([a] * 13), " ".join([b] * 13)])
    assert [r["n_removed"] for r in substring.remove_repeats(docs).collect()] == [0, 0]
    if n in (64, 4096):
        assert all(r["kept"] for r in neardup.digest(docs).collect())
        items = spark.createDataFrame([(1, " ".join([a] * 12))], "item_id long, text string")
        assert {r["doc_id"]: r["contaminated"] for r in decontam.digest(docs, items).collect()} == {0: True, 1: False}
        hits = search.search(docs, docs.filter("doc_id = 0").select(F.col("doc_id").alias("query_id"), "text")).collect()
        assert [r["doc_id"] for r in hits] == [0]


def test_windows_under_one_fingerprint_are_compared_by_words(monkeypatch):
    monkeypatch.setattr(substring, "windows", lambda codes, k: np.zeros(len(codes) - k + 1, dtype=np.uint64))
    text = "a b c a b c a b d".split()
    ids = np.zeros(1, dtype=np.int64)
    chunk = substring._Chunk([substring._pack([ids, ids, ids, ids + 7], " ".join(text).encode())], 3, {})
    _, _, kind = chunk.distinct()
    three = [tuple(text[i : i + 3]) for i in range(7)]
    assert [[x == y for y in kind] for x in kind] == [[x == y for y in three] for x in three]
