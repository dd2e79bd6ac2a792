"""DuckDB SQL for the operators' queries, each by a plain way of its own."""

from __future__ import annotations

from . import mixing, secrets

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
SPACED = r"[^\x20\x09-\x0D]+"
ALNUM = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"


def _q(text: str) -> str:
    return "'" + text.replace("'", "''") + "'"


def _lowered(text: str) -> str:
    return f"translate(coalesce({text}, ''), '{_UPPER}', '{_LOWER}')"


def _matches(t: str, pattern: str) -> str:
    """List of (s, e, hit) of the leftmost matches in t."""
    hits, pieces = f"regexp_extract_all({t}, {_q(pattern)})", f"string_split_regex({t}, {_q(pattern)})"
    before = f"coalesce(list_sum(list_transform(list_slice({pieces}, 1, i), lambda x: length(x))), 0) + coalesce(list_sum(list_transform(list_slice({hits}, 1, i - 1), lambda x: length(x))), 0)"
    return f"list_transform(range(1, len({hits}) + 1), lambda i: {{'s': ({before})::BIGINT, 'hit': ({hits})[i]}})"


def op1() -> str:
    base = " UNION ALL ".join(
        f"SELECT doc_id, {n} AS k, m.s AS s, m.s + length(m.hit) AS e FROM (SELECT doc_id, unnest({_matches('t', p)}) AS m FROM docs){where}"
        for n, p, where in ((0, secrets.ASSIGN, f" WHERE length(regexp_extract(m.hit, {_q(secrets.ASSIGN)}, 2)) >= {secrets.LEAST_VALUE}"), (1, secrets.ACCESS, ""), (2, secrets.HEX, ""))
    )
    limit = "CASE " + " ".join(f"WHEN regexp_matches(c, {_q(whole)}) AND " + " AND ".join(f"regexp_matches(c, {_q(p)})" for p in parts) + f" THEN {secrets.most_sum(bits)}" for whole, parts, bits in secrets.CLASSES.values()) + " END"
    allowed = " OR ".join(f"regexp_matches(c, {_q(p)})" for p in secrets.ALLOWED)
    table = "[" + ", ".join(str(secrets.millionths(i)) for i in range(secrets.WINDOW + 1)) + "]"
    w = secrets.WINDOW
    return f"""
    WITH docs AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
    base AS ({base}),
    cand AS (SELECT doc_id, m.s AS s, m.s + length(m.hit) AS e, m.hit AS c FROM (SELECT doc_id, unnest({_matches('t', secrets.CANDIDATE)}) AS m FROM docs)
      WHERE regexp_matches(m.hit, '[0-9]')),
    open AS (SELECT *, {limit} AS most FROM cand WHERE NOT ({allowed})
      AND NOT EXISTS (SELECT 1 FROM base WHERE base.doc_id = cand.doc_id AND base.s < cand.e AND cand.s < base.e)),
    windows AS (SELECT doc_id, s, e, c, most, i, string_split(substr(c, i + 1, {w}), '') AS chars
      FROM (SELECT *, unnest(range(0, length(c) - {w} + 1)) AS i FROM open WHERE most IS NOT NULL)),
    hot AS (SELECT doc_id, s + min(i) AS a, s + max(i) + {w} AS b FROM windows
      WHERE list_sum(list_transform(list_distinct(chars), lambda x: ({table})[len(list_filter(chars, lambda y: y = x)) + 1])) <= most GROUP BY doc_id, s, e, c),
    spans AS (SELECT * FROM base UNION ALL SELECT doc_id, 3, a, b FROM hot),
    named AS (SELECT doc_id, k, s, e, {_q(','.join(secrets.KINDS))}.split(',')[k + 1] || ':' || s || ':' || e AS x FROM spans)
    SELECT d.doc_id, count(*) FILTER (k = 0) AS n_assign, count(*) FILTER (k = 1) AS n_access, count(*) FILTER (k = 2) AS n_hex,
      sha256(coalesce(string_agg(x, ',' ORDER BY s, k) FILTER (k < 3), '')) AS base_sha256, coalesce(string_agg(x, ',' ORDER BY s, k), '') AS spans
    FROM docs d LEFT JOIN named n ON n.doc_id = d.doc_id GROUP BY d.doc_id"""


def op2(k: int = 3, num: int = 85, den: int = 100, docs: str = "documents") -> str:
    return f"""
    WITH RECURSIVE words AS (SELECT doc_id, regexp_extract_all({_lowered('text')}, {_q(SPACED)}) AS w FROM {docs}),
    shingles AS (SELECT DISTINCT doc_id, g FROM (SELECT doc_id, unnest(CASE WHEN len(w) = 0 THEN []::VARCHAR[] WHEN len(w) < {k} THEN [array_to_string(w, ' ')]
      ELSE list_transform(range(1, len(w) - {k} + 2), lambda i: array_to_string(list_slice(w, i, i + {k - 1}), ' ')) END) AS g FROM words)),
    sizes AS (SELECT doc_id, count(*) AS n FROM shingles GROUP BY doc_id),
    common AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM shingles a JOIN shingles b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY ALL),
    edges AS (SELECT x, y FROM common JOIN sizes p ON p.doc_id = x JOIN sizes q ON q.doc_id = y WHERE {den} * c >= {num} * (p.n + q.n - c)),
    sym AS (SELECT x, y FROM edges UNION ALL SELECT y, x FROM edges),
    reach AS (SELECT x AS doc_id, x AS ref FROM sym UNION SELECT r.doc_id, s.y FROM reach r JOIN sym s ON s.x = r.ref),
    lowest AS (SELECT doc_id, min(ref) AS c FROM reach GROUP BY doc_id)
    SELECT d.doc_id, coalesce(n, 0) AS n_shingles, coalesce(c, d.doc_id) AS component_id, d.doc_id = coalesce(c, d.doc_id) AS kept
    FROM {docs} d LEFT JOIN sizes s ON s.doc_id = d.doc_id LEFT JOIN lowest l ON l.doc_id = d.doc_id"""


def op4() -> str:
    w = "[" + ", ".join(map(str, mixing.WEIGHTS)) + "]"
    return f"""
    WITH sized AS (SELECT doc_id, source, coalesce(len(regexp_extract_all(text, {_q(SPACED)})), 0) AS size, md5(coalesce(doc_id::VARCHAR, '')) AS h FROM documents),
    per AS (SELECT source, sum(size)::BIGINT AS source_size, row_number() OVER (ORDER BY source NULLS LAST) AS no FROM sized GROUP BY source),
    weighed AS (SELECT *, ({w})[(no - 1) % {len(mixing.WEIGHTS)} + 1]::BIGINT AS w, {mixing.MOST} * source_size AS cap FROM per),
    levels AS (SELECT *, (sum(source_size) OVER ()::BIGINT * {mixing.SHARE_NUM} - coalesce(sum(cap) OVER o, 0)::BIGINT * {mixing.SHARE_DEN})
        / ({mixing.SHARE_DEN} * (sum(w) OVER ()::BIGINT - coalesce(sum(w) OVER o, 0)::BIGINT)) AS level
      FROM weighed WINDOW o AS (ORDER BY cap / w, no ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
    final AS (SELECT arg_min(level, (cap / w, no)) AS f FROM levels WHERE level < cap / w),
    targets AS (SELECT *, CASE WHEN level >= cap / w OR f IS NULL THEN cap::DOUBLE ELSE w * f END AS target,
      ('0x' || substr(md5('mix:' || no), 1, 7))::BIGINT / {float(16**7)} AS u FROM levels LEFT JOIN final ON true),
    ranked AS (SELECT s.doc_id, size, source_size, target, CASE WHEN source_size > 0 THEN target / source_size ELSE 0 END AS rate, u,
      row_number() OVER (PARTITION BY s.source ORDER BY size, h, doc_id NULLS FIRST) AS r FROM sized s JOIN targets t ON s.source IS NOT DISTINCT FROM t.source)
    SELECT doc_id, size, source_size, target, greatest(floor(r * rate + u) - floor((r - 1) * rate + u), 0)::BIGINT * size AS taken FROM ranked"""


def _items(window: int) -> str:
    return f"""items AS (SELECT item_id, regexp_extract_all({_lowered('text')}, {_q(ALNUM)}) AS w FROM benchmark),
    wins AS (SELECT DISTINCT item_id, len(x) AS n, array_to_string(x, ' ') AS g FROM (SELECT item_id, unnest(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < {window} THEN [w]
      ELSE list_transform(range(1, len(w) - {window} + 2), lambda i: list_slice(w, i, i + {window - 1})) END) AS x FROM items))"""


def op5(window: int = 10) -> str:
    return f"""
    WITH {_items(window)},
    lens AS (SELECT DISTINCT n FROM wins),
    words AS (SELECT doc_id, regexp_extract_all({_lowered('text')}, {_q(ALNUM)}) AS w FROM documents),
    found AS (SELECT doc_id, i, x.n, item_id, x.g FROM (SELECT doc_id, n, i, array_to_string(list_slice(w, i, i + n - 1), ' ') AS g
        FROM (SELECT doc_id, w, n, unnest(range(1, len(w) - n + 2)) AS i FROM words, lens)) x JOIN wins ON wins.n = x.n AND wins.g = x.g),
    hit AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + n)) AS p FROM found) GROUP BY doc_id),
    named AS (SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS x FROM (SELECT DISTINCT doc_id, item_id::VARCHAR AS item FROM found) GROUP BY doc_id),
    spots AS (SELECT DISTINCT item_id, i AS q, array_to_string(list_slice(w, i, i + {window - 1}), ' ') AS g FROM (SELECT item_id, w, unnest(range(1, greatest(len(w) - {window} + 1, 1) + 1)) AS i FROM items WHERE len(w) > 0)),
    lines AS (SELECT doc_id, item, i, n, d, i - row_number() OVER (PARTITION BY doc_id, item, n, d ORDER BY i) AS run FROM (SELECT DISTINCT doc_id, f.item_id::VARCHAR AS item, i, n, i - q AS d FROM found f JOIN spots s ON s.item_id = f.item_id AND s.g = f.g)),
    runs AS (SELECT doc_id, item, min(i) - 1 AS start, max(i) + any_value(n) - min(i) AS size FROM lines GROUP BY doc_id, item, n, d, run),
    most AS (SELECT doc_id, size, start, item FROM (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY size DESC, start, item) AS rk FROM runs) WHERE rk = 1)
    SELECT d.doc_id, len(w) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(x, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated,
      coalesce(m.size, 0) AS longest_match, m.start AS longest_start, m.item AS longest_item
    FROM words d LEFT JOIN hit USING (doc_id) LEFT JOIN named USING (doc_id) LEFT JOIN most m USING (doc_id)"""


def op7(size: int = 13) -> str:
    return f"""
    WITH words AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), {_q(SPACED)}) AS w FROM documents),
    wins AS (SELECT doc_id, i, array_to_string(list_slice(w, i, i + {size - 1}), ' ') AS g FROM (SELECT doc_id, w, unnest(range(1, len(w) - {size} + 2)) AS i FROM words)),
    firsts AS (SELECT g, min(doc_id) AS d FROM wins GROUP BY g),
    gone AS (SELECT doc_id, list(DISTINCT p) AS ps FROM (SELECT doc_id, unnest(range(i, i + {size})) AS p FROM wins JOIN firsts USING (g) WHERE d < doc_id) GROUP BY doc_id),
    kept AS (SELECT doc_id, w, CASE WHEN ps IS NULL THEN w ELSE list_filter(w, lambda x, i: NOT list_contains(ps, i)) END AS k FROM words LEFT JOIN gone USING (doc_id))
    SELECT doc_id, len(w) AS n_words, len(w) - len(k) AS n_removed, sha256(array_to_string(k, ' ')) AS kept_sha256 FROM kept"""


def op8(least: int = 100) -> str:
    return f"""
    WITH p AS (SELECT page_id, strlen(coalesce(html, '')) AS n, sha256(coalesce(html, '')) AS h FROM pages),
    f AS (SELECT *, CASE WHEN n >= {least} THEN min(page_id) OVER (PARTITION BY h) END AS first FROM p)
    SELECT page_id, n AS payload_bytes, h AS payload_digest, CASE WHEN first IS DISTINCT FROM page_id AND first IS NOT NULL THEN 'revisit' ELSE 'response' END AS record_type,
      CASE WHEN first IS DISTINCT FROM page_id THEN first END AS refers_to FROM f"""


def op9(k: int = 10) -> str:
    return f"""
    WITH words AS (SELECT doc_id, regexp_extract_all({_lowered('text')}, {_q(ALNUM)}) AS w FROM documents),
    stats AS (SELECT count(*) AS n, avg(len(w)) AS mean FROM words),
    tf AS (SELECT doc_id, t, count(*) AS tf, any_value(len) AS len FROM (SELECT doc_id, len(w) AS len, unnest(w) AS t FROM words) GROUP BY doc_id, t),
    df AS (SELECT t, count(*) AS df FROM tf GROUP BY t),
    weights AS (SELECT doc_id, t, ln(1 + (n - df + 0.5) / (df + 0.5)) * tf * 2.2 / (tf + 1.2 * (0.25 + 0.75 * len / mean)) AS x FROM tf JOIN df USING (t), stats),
    scores AS (SELECT q.doc_id AS query_id, w.doc_id, round(sum(x), 6) AS score FROM tf q JOIN weights w ON q.t = w.t WHERE q.doc_id % 100 = 0 GROUP BY ALL),
    ranked AS (SELECT query_id, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, doc_id) AS rank, doc_id, score FROM scores)
    SELECT query_id, rank, doc_id, score FROM ranked WHERE rank <= {k}"""
