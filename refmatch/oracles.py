"""DuckDB counterparts of the queries, built from common table expressions."""

from __future__ import annotations

from refmatch.operators.dirty import ABBREVIATIONS, PROFILES, cumulative

DELIMS = r"[ \t\r\n]+"


def _toks(c: str) -> str:
    return f"list_filter(string_split_regex(lower(coalesce({c}, '')), '{DELIMS}'), lambda x: x <> '')"


_HEAD = "list_filter(string_split_regex(lower(text), '[^a-z0-9]+'), lambda x: x <> '')"
REL = {
    "docref": f"""docref AS (SELECT min(doc_id) AS tid, a1, a2, a3, a4 FROM (SELECT doc_id, array_to_string(list_slice(t, 1, 5), ' ') AS a1,
      CASE WHEN len(t) > 5 THEN array_to_string(list_slice(t, 6, 7), ' ') END AS a2, source AS a3, lpad(n_chars::VARCHAR, 5, '0') AS a4
      FROM (SELECT *, {_HEAD} AS t FROM documents WHERE lang = 'en')) GROUP BY a1, a2, a3, a4)""",
    "custref": "custref AS (SELECT c_custkey AS tid, c_name AS a1, n_name AS a2, r_name AS a3, c_mktsegment AS a4 FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)",
    "partref": "partref AS (SELECT p_partkey AS tid, p_name AS a1, p_brand AS a2, p_type AS a3, p_size::VARCHAR AS a4 FROM part)",
    "suppref": "suppref AS (SELECT s_suppkey AS tid, s_name AS a1, n_name AS a2, r_name AS a3 FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)",
    "orgref": f"""heads AS (SELECT h, row_number() OVER (ORDER BY doc_id) - 1 AS no, count(*) OVER () AS n FROM (SELECT doc_id, ({_HEAD})[3] AS h FROM documents WHERE lang = 'en') WHERE h IS NOT NULL),
    orgref AS (SELECT min(tid) AS tid, a1, a2, a3, a4 FROM (SELECT c_custkey AS tid, h || ' ' || lower(c_mktsegment) || ' ' || (['corporation', 'company', 'incorporated', 'limited'])[c_custkey % 4 + 1] AS a1,
      replace(lower(n_name), '_', ' ') AS a2, lower(r_name) AS a3, lpad((c_nationkey * 37 + c_custkey % 7)::VARCHAR, 5, '0') AS a4
      FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey JOIN heads ON c_custkey % n = no) GROUP BY a1, a2, a3, a4)""",
}


def tokens(rel: str, name: str, key: str = "tid", cols: int = 4) -> str:
    raw = " UNION ALL ".join(f"SELECT {key} AS id, {i} AS col, {_toks(f'a{i}')} AS t FROM {rel}" for i in range(1, cols + 1))
    return f"""{name} AS (SELECT id, col, row_number() OVER (PARTITION BY id, col ORDER BY p) AS pos, token FROM
      (SELECT id, col, token, min(p) AS p FROM (SELECT id, col, unnest(t) AS token, unnest(range(1, len(t) + 1)) AS p FROM ({raw})) GROUP BY id, col, token))"""


def _cell(toks: str, buckets: int) -> str:
    return f"(('0x' || substr(md5({toks}.col || ':' || {toks}.token), 1, 8))::BIGINT % {buckets})::VARCHAR"


def vocab(rel: str, toks: str = "rt", weight: str = "idf", column_weights: tuple[float, ...] | None = None, buckets: int = 0) -> str:
    """vocab and defaults; with buckets, vocab has a bucket's number for the token."""
    value = {"idf": f"ln((SELECT count(*) FROM {rel}) / count(*))", "unit": "1.0", "length": "length(token)::DOUBLE"}[weight]
    if column_weights:
        value = f"{value} * ([{', '.join(map(str, column_weights))}])[col]"
    words = f"vocab AS (SELECT col, token, count(*) AS freq, {value} AS weight FROM {toks} GROUP BY col, token)"
    if buckets:
        n = f"(SELECT count(*) FROM {rel})"
        words = f"vocab AS (SELECT col, cell AS token, least(count(*), {n}) AS freq, ln({n} / least(count(*), {n})) AS weight FROM (SELECT col, {_cell(toks, buckets)} AS cell FROM {toks}) GROUP BY col, cell)"
    return f"""{words},
    defaults AS (SELECT col, count(*) AS n_distinct, avg(weight) AS mean_weight FROM vocab GROUP BY col)"""


def weighed(toks: str, name: str, buckets: int = 0) -> str:
    key = _cell("t", buckets) if buckets else "t.token"
    return f"{name} AS (SELECT t.*, coalesce(v.weight, d.mean_weight, 0)::DOUBLE AS w FROM {toks} t LEFT JOIN vocab v ON v.col = t.col AND v.token = {key} LEFT JOIN defaults d ON d.col = t.col)"


def base(rel: str, cols: int = 4, **options: object) -> str:
    return ", ".join([REL[rel], tokens(rel, "rt", cols=cols), vocab(rel, **options)])


def _u(seed: int, i: int, what: str) -> str:
    return f"(('0x' || substr(md5(concat_ws('|', '{seed}', tid::VARCHAR, '{i}', '{what}')), 1, 8))::BIGINT / {float(2**32)})"


def _spelt(t: str, seed: int, i: int) -> str:
    p, op, ch = f"(floor({_u(seed, i, 'char')} * length({t}))::BIGINT + 1)", _u(seed, i, "op"), f"chr(97 + floor({_u(seed, i, 'letter')} * 26)::INT)"
    s = f"least({p}, length({t}) - 1)"
    return f"""CASE WHEN {op} < 0.25 OR (length({t}) < 2 AND {op} >= 0.5) THEN left({t}, {p} - 1) || {ch} || substr({t}, {p} + 1)
      WHEN {op} < 0.5 THEN left({t}, {p} - 1) || {ch} || substr({t}, {p}) WHEN {op} < 0.75 THEN left({t}, {p} - 1) || substr({t}, {p} + 1)
      ELSE left({t}, {s} - 1) || substr({t}, {s} + 1, 1) || substr({t}, {s}, 1) || substr({t}, {s} + 2) END"""


def seeds(rel: str, n: str, seed: int = 0) -> str:
    return f"seeds AS (SELECT * FROM {rel} ORDER BY md5('{seed}:' || tid), tid LIMIT {n})"


def dirty(rel: str, profile: str, n: str, cols: int = 4, seed: int = 0, mode: str = "uniform", only: int | None = None, name: str = "inputs") -> str:
    """Dirty copies of seeds; in mode frequency, vocab must stand before."""
    short = "MAP {" + ", ".join(f"'{a}': '{b}'" for a, b in ABBREVIATIONS.items()) + "}"
    out, kinds, places = [], [], []
    for i in range(1, cols + 1):
        t, n_t = f"t{i}", f"len(t{i})"
        pos = f"p{i}"
        chosen = f"t{i}[{pos}]"
        kind = "CASE " + " ".join(f"WHEN {_u(seed, i, 'kind')} < {end} THEN {k}" for k, end in cumulative(i == 1)[:-1]) + " ELSE 6 END"
        kind = f"(CASE WHEN {_u(seed, i, 'hit')} < {PROFILES[profile][i - 1]} AND {n_t} > 0 THEN {only or kind} ELSE 0 END)"
        changed = lambda new, t=t, pos=pos: f"array_to_string(list_transform({t}, lambda x, j: CASE WHEN j = {pos} THEN {new} ELSE x END), ' ')"
        misspelt = changed(_spelt(chosen, seed, i))
        short_form = changed(f"coalesce(({short})[{chosen}], left({chosen}, 1) || translate(substr({chosen}, 2), 'aeiou', ''))")
        at = f"least({pos}, {n_t} - 1)"
        crossed = f"array_to_string(list_transform({t}, lambda x, j: CASE WHEN j = {at} THEN {t}[{at} + 1] WHEN j = {at} + 1 THEN {t}[{at}] ELSE x END), ' ')"
        plain = f"array_to_string({t}, ' ')"
        cut = f"left({plain}, greatest(1, length({plain}) - 1 - floor({_u(seed, i, 'char')} * 5)::INT))"
        out.append(f"CASE WHEN {n_t} = 0 THEN a{i} WHEN k{i} = 1 THEN {misspelt} WHEN k{i} = 2 THEN {short_form} WHEN k{i} = 3 THEN NULL WHEN k{i} = 4 THEN {cut} WHEN k{i} = 5 THEN array_to_string({t}, '') WHEN k{i} = 6 THEN CASE WHEN {n_t} > 1 THEN {crossed} ELSE {misspelt} END ELSE {plain} END AS a{i}")
        kinds.append(f"{kind} AS k{i}")
        uniform = f"floor({_u(seed, i, 'pos')} * {n_t})::BIGINT + 1"
        places.append(f"{uniform} AS p{i}" if mode == "uniform" else f"coalesce((SELECT place FROM places c WHERE c.tid = s.tid AND c.col = {i}), {uniform}) AS p{i}")
    before = ""
    if mode == "frequency":
        raw = " UNION ALL ".join(f"SELECT tid, {i} AS col, {_u(seed, i, 'pos')} AS u, {_toks(f'a{i}')} AS t FROM seeds" for i in range(1, cols + 1))
        before = f"""places AS (SELECT tid, col, min(p) AS place FROM (SELECT tid, x.col, p, u, sum(freq) OVER (PARTITION BY tid, x.col ORDER BY p ROWS UNBOUNDED PRECEDING) AS upto, sum(freq) OVER (PARTITION BY tid, x.col) AS total
          FROM (SELECT tid, col, u, unnest(t) AS token, unnest(range(1, len(t) + 1)) AS p FROM ({raw})) x JOIN vocab v ON v.col = x.col AND v.token = x.token) WHERE upto > u * total GROUP BY tid, col), """
    split = ", ".join(f"{_toks(f'a{i}')} AS t{i}" for i in range(1, cols + 1))
    return f"""{seeds(rel, n, seed)}, {before}
    split AS (SELECT *, {split} FROM seeds), picked AS (SELECT *, {', '.join(places)}, {', '.join(kinds)} FROM split s),
    {name} AS (SELECT tid AS input_id, {', '.join(out)}, tid AS seed_tid, {' || '.join(f"k{i}::VARCHAR" for i in range(1, cols + 1))} AS kinds FROM picked)"""


def half(rel: str, most: int = 1655) -> str:
    return f"(SELECT least({most}, count(*) // 2) FROM {rel})"


def prepared(cols: int = 4, buckets: int = 0) -> str:
    """it, iw: tokens of inputs and with weights; rw of the reference; wu."""
    return ", ".join([tokens("inputs", "it", "input_id", cols), weighed("it", "iw", buckets), weighed("rt", "rw", buckets), "wu AS (SELECT input_id, coalesce(sum(w), 0) AS w_u FROM inputs LEFT JOIN iw ON iw.id = input_id GROUP BY input_id)"])


def costs(pairs: str, cols: int = 4, c_ins: float = 0.5, transposition: str | float | None = None) -> str:
    """tc (input_id, tid, cost) of pairs by a recursive table over the rows of each column's programme."""
    swap = {"avg": "(a[i].w + a[i + 1].w) / 2", "min": "least(a[i].w, a[i + 1].w)", "max": "greatest(a[i].w, a[i + 1].w)"}.get(transposition, str(transposition))
    cell = "least(r[j + 1] + x.w, r[j] + levenshtein(x.token, b[j].token) / greatest(length(x.token), length(b[j].token))::DOUBLE * x.w"
    if transposition:
        cell += f", CASE WHEN i > 0 AND j > 1 AND x.token = b[j - 1].token AND a[i].token = b[j].token THEN r0[j - 1] + {swap} ELSE 1e300 END"
    cell += ")"
    return f"""al AS (SELECT id, col, list({{'token': token, 'w': w}} ORDER BY pos) AS a FROM iw GROUP BY id, col), bl AS (SELECT id, col, list({{'token': token, 'w': w}} ORDER BY pos) AS b FROM rw GROUP BY id, col),
    lists AS (SELECT p.input_id, p.tid, c.col, coalesce(a, []) AS a, coalesce(b, []) AS b FROM (SELECT DISTINCT input_id, tid FROM {pairs}) p CROSS JOIN (SELECT unnest(range(1, {cols + 1})) AS col) c
      LEFT JOIN al ON al.id = p.input_id AND al.col = c.col LEFT JOIN bl ON bl.id = p.tid AND bl.col = c.col),
    ahead AS (SELECT *, list_transform(range(0, len(b) + 1), lambda j: coalesce(list_sum(list_transform(b[1:j], lambda y: {c_ins} * y.w)), 0)::DOUBLE) AS r FROM lists),
    dp AS (SELECT input_id, tid, col, a, b, 0 AS i, r, r AS r0 FROM ahead
      UNION ALL SELECT input_id, tid, col, a, b, i + 1, list_reduce(list_prepend([r[1] + x.w], list_transform(range(1, len(b) + 1), lambda j: [{cell}, {c_ins} * b[j].w])), lambda done, y: list_append(done, least(y[1], done[len(done)] + y[2]))), r
      FROM (SELECT *, a[i + 1] AS x FROM dp WHERE i < len(a))),
    tc AS (SELECT input_id, tid, sum(r[len(r)]) AS cost FROM dp WHERE i = len(a) GROUP BY input_id, tid),
    sims AS (SELECT tc.input_id, tid, cost, CASE WHEN w_u > 0 THEN 1 - least(cost / w_u, 1) ELSE CASE WHEN cost = 0 THEN 1.0 ELSE 0.0 END END AS similarity FROM tc JOIN wu ON wu.input_id = tc.input_id)"""


def top(k: int | None = 1, c: float = 0.0, sims: str = "sims") -> str:
    limit = f" AND rnk <= {k}" if k else ""
    return f"""matches AS (SELECT input_id, rnk, tid, similarity FROM (SELECT *, row_number() OVER (PARTITION BY input_id ORDER BY similarity DESC, tid) AS rnk FROM (SELECT input_id, tid, round(similarity, 9) AS similarity FROM {sims})) WHERE similarity >= {c}{limit})"""


def signed(toks: str, name: str, q: int = 4, h: int = 2, with_token: bool = True) -> str:
    """(col, token, coord, gram, share) of the distinct tokens."""
    part = 0.5 if with_token else 1.0
    parts = []
    if h:
        grams = f"CASE WHEN length(token) <= {q} THEN [token] ELSE list_transform(range(1, length(token) - {q} + 2), lambda i: substr(token, i, {q})) END"
        parts.append(f"""SELECT col, token, coord, gram, {part} / count(*) OVER (PARTITION BY col, token) AS share FROM
          (SELECT col, token, coord, arg_min(g, md5(coord || ':' || g)) AS gram FROM (SELECT col, token, unnest({grams}) AS g FROM (SELECT DISTINCT col, token FROM {toks})), (SELECT unnest(range(1, {h + 1})) AS coord)
          WHERE coord = 1 OR length(token) > {q} GROUP BY col, token, coord)""")
    if with_token:
        parts.append(f"SELECT DISTINCT col, token, 0 AS coord, token AS gram, {1.0 if h == 0 else 0.5} AS share FROM {toks}")
    return f"{name} AS ({' UNION ALL '.join(parts)})"


def index(stop: int | None = 10_000, **sig: object) -> str:
    cut = f"CASE WHEN count(*) > {stop} THEN NULL ELSE list(tid ORDER BY tid) END" if stop else "list(tid ORDER BY tid)"
    return f"""{signed('rt', 'rsig', **sig)},
    post AS (SELECT DISTINCT gram, coord, s.col, id AS tid FROM rt JOIN rsig s ON s.col = rt.col AND s.token = rt.token),
    idx AS (SELECT gram, coord, col, count(*) AS freq, {cut} AS tids FROM post GROUP BY gram, coord, col)"""


def probes(order: str = "weight", **sig: object) -> str:
    keys = "iw.col, iw.pos, coord" if order == "as_is" else "round(w * share, 9) DESC, iw.col, iw.token, coord"
    return f"""{signed('it', 'isig', **sig)},
    probes AS (SELECT id AS input_id, iw.col, iw.token, coord, gram, w * share AS w, row_number() OVER (PARTITION BY id ORDER BY {keys}) AS rnk
      FROM iw JOIN isig s ON s.col = iw.col AND s.token = iw.token WHERE w > 0)"""


SCORES = """scores AS (SELECT input_id, tid, sum(w) AS score, min(rnk) AS first_rnk FROM (SELECT p.*, unnest(tids) AS tid FROM probes p JOIN idx i ON i.gram = p.gram AND i.coord = p.coord AND i.col = p.col WHERE tids IS NOT NULL) GROUP BY input_id, tid)"""


def query(*parts: str) -> str:
    return "WITH RECURSIVE " + ",\n".join(parts[:-1]) + "\n" + parts[-1]


def score_lookup(rel: str, profile: str = "D2", n: str | None = None, k: int | None = 1, c: float = 0.0, stop: int | None = 10_000, most: int = 1655, only: int | None = None, column_weights: tuple[float, ...] | None = None, buckets: int = 0, c_ins: float = 0.5, transposition: str | float | None = None, order: str = "weight", **sig: object) -> list[str]:
    words = base(rel, column_weights=column_weights, buckets=buckets)
    return [words, dirty(rel, profile, n or half(rel, most), only=only), prepared(buckets=buckets), index(stop, **sig), probes(order, **sig), SCORES, costs("scores", c_ins=c_ins, transposition=transposition), top(k, c)]


def early_stop(points: str) -> str:
    """ends (input_id, ended, early, leader, leader_sim), touched and tried: where each input's probing ends (k = 1, printed bound).

    points: table of the probe ranks (input_id, b) after which the tests are made. scores, sims and matches stand before.
    """
    return f"""points AS ({points}), np AS (SELECT input_id, max(rnk) AS n FROM probes GROUP BY input_id),
    hit AS (SELECT p.input_id, p.rnk, p.w, unnest(tids) AS tid FROM probes p JOIN idx i ON i.gram = p.gram AND i.coord = p.coord AND i.col = p.col WHERE tids IS NOT NULL),
    weight AS (SELECT t.input_id, b, sum(w) FILTER (rnk <= b) AS w_seen, sum(w) AS w_all FROM points t JOIN probes p ON p.input_id = t.input_id GROUP BY ALL),
    upto AS (SELECT t.input_id, b, tid, sum(w) AS score FROM points t JOIN hit h ON h.input_id = t.input_id AND h.rnk <= b GROUP BY ALL),
    led AS (SELECT *, row_number() OVER (PARTITION BY input_id, b ORDER BY round(score, 9) DESC, tid) AS rk FROM upto),
    two AS (SELECT input_id, b, max(tid) FILTER (rk = 1) AS leader, max(score) FILTER (rk = 1) AS s_k, coalesce(max(score) FILTER (rk = 2), 0) AS s_next FROM led WHERE rk <= 2 GROUP BY ALL),
    tried AS (SELECT t.input_id, t.b, leader, s.similarity AS leader_sim, s.similarity >= (s_next + w_all - w_seen) / w_u - 1e-9 AS proved
      FROM two t JOIN weight w ON w.input_id = t.input_id AND w.b = t.b JOIN wu ON wu.input_id = t.input_id JOIN sims s ON s.input_id = t.input_id AND s.tid = leader WHERE s_k / w_seen * w_all > s_next + (w_all - w_seen) + 1e-12),
    closed AS (SELECT input_id, min(b) AS b FROM tried WHERE proved GROUP BY input_id),
    ends AS (SELECT i.input_id, coalesce(c.b, n, 0) AS ended, c.b IS NOT NULL AS early, leader, leader_sim FROM inputs i LEFT JOIN np ON np.input_id = i.input_id LEFT JOIN closed c ON c.input_id = i.input_id LEFT JOIN tried t ON t.input_id = c.input_id AND t.b = c.b),
    touched AS (SELECT e.input_id, count(tid) AS tids_processed, count(DISTINCT tid) AS tids_admitted FROM ends e LEFT JOIN hit h ON h.input_id = e.input_id AND rnk <= ended GROUP BY e.input_id),
    counted AS (SELECT e.*, least(ended, coalesce(n, 0)) AS lookups, tids_processed, tids_admitted, (SELECT count(*) FROM tried t WHERE t.input_id = e.input_id AND (NOT early OR t.b <= ended)) + CASE WHEN early THEN 0 ELSE tids_admitted END AS fetched
      FROM ends e JOIN touched t ON t.input_id = e.input_id LEFT JOIN np ON np.input_id = e.input_id),
    answers AS (SELECT e.input_id, 1 AS rnk, coalesce(leader, tid) AS tid, round(coalesce(leader_sim, similarity), 9) AS similarity FROM ends e LEFT JOIN matches m ON m.input_id = e.input_id WHERE coalesce(leader, tid) IS NOT NULL)"""


#: Tests after every probe but the last of an input; tests after 1, 2, 4, ... probes, short of the longest list of the batch.
EVERY_PROBE = "SELECT p.input_id, rnk AS b FROM probes p JOIN (SELECT input_id, max(rnk) AS n FROM probes GROUP BY input_id) x ON x.input_id = p.input_id WHERE rnk < n"
DOUBLING = "SELECT input_id, b FROM (SELECT DISTINCT input_id FROM probes), (SELECT unnest([(1 << x)::BIGINT for x in range(0, 16)]) AS b) WHERE b < (SELECT max(rnk) FROM probes)"
