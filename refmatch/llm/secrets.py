"""Secret scan: fixed patterns, and windows of high Shannon entropy over candidate strings. Native columns only.

Each candidate string (a run of key-like characters) is slid over by a window;
counts of the characters in it are updated by the one that enters and the one
that leaves, and with them the sum of c*log2(c), kept in whole millionths so
that every engine decides alike. A window counts as hot when its entropy
reaches the threshold of the candidate's character class; candidates on the
allow-list, and those that touch a pattern's span, are suppressed. That is the
scan of op1, as its SQL states it; redact instead cuts a pattern's spans and the
allow-list's words out of the text first, and judges what remains.

Null and empty texts have no spans. Rows are judged one by one: repeated rows,
null ids and other columns change nothing.
"""

from __future__ import annotations

import math
import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# The three patterns, their least lengths, and the kinds in order.
_WORD = "([Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|[Aa][Pp][Ii]_?[Kk][Ee][Yy])"
ASSIGN = _WORD + r"""["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = "AKIA[A-Z0-9]{14,}"  # 18 characters or more in all
HEX = "[0-9a-f]{16,}"
LEAST_VALUE = 12
KINDS = ("assign", "access", "hex", "entropy")

WINDOW = 20
CANDIDATE = "[A-Za-z0-9+/_-]{%d,}" % WINDOW
ALPHABET = "abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789+/_-"
#: Character class -> (pattern that all of the candidate has, patterns that occur in it, least bits a character).
CLASSES = {
    "mixed": ("^[A-Za-z0-9+/_-]+$", ("[a-z]", "[A-Z]", "[0-9]"), 3.7),
    "lower": ("^[a-z0-9_-]+$", ("[a-z]", "[0-9]"), 3.5),
    "upper": ("^[A-Z0-9_-]+$", ("[A-Z]", "[0-9]"), 3.5),
}
#: Known harmless forms: UUIDs, paths and slugs of plain words, placeholders, runs of the alphabet or the digits.
ALLOWED = (
    "^[0-9a-fA-F]{8}-[0-9a-fA-F]{4}-[0-9a-fA-F]{4}-[0-9a-fA-F]{4}-[0-9a-fA-F]{12}$",
    "^[/_-]*([A-Za-z]+|[0-9]{1,6})([/_-]+([A-Za-z]+|[0-9]{1,6}))*[/_-]*$",
    "[Ee][Xx][Aa][Mm][Pp][Ll][Ee]|EXAMPLE|[Pp]laceholder|[Cc]hangeme|[Dd]ummy",
    "abcdefghij|ABCDEFGHIJ|0123456789",
    "^[A-Za-z]+[0-9]{0,4}$",
)


#: The words of ALLOWED that stand anywhere in a candidate.
ALLOWED_WORDS = tuple(w for p in ALLOWED if not p.startswith("^") for w in p.split("|"))


def millionths(c: int) -> int:
    """c*log2(c) in whole millionths."""
    return round(c * math.log2(c) * 1e6) if c > 1 else 0


def most_sum(bits: float, width: int = WINDOW) -> int:
    """Largest sum of c*log2(c) of a window whose entropy is bits or more, in millionths."""
    return math.floor(width * (math.log2(width) - bits) * 1e6)


def spans_of(text: Column, pattern: str, found: Column | None = None) -> Column:
    """Leftmost non-overlapping matches: array of (start, end, hit), in code points, end exclusive."""
    found = F.regexp_extract_all(text, F.lit(pattern), F.lit(0)) if found is None else found
    pieces = F.split(text, pattern, -1)
    empty = F.expr("named_struct('at', 0, 'out', cast(array() as array<struct<start:int,end:int,hit:string>>))")

    def step(acc: Column, pair: Column) -> Column:
        start = acc["at"] + F.length(pair["piece"])
        end = start + F.length(pair["hit"])
        return F.struct(end.alias("at"), F.concat(acc["out"], F.array(F.struct(start.alias("start"), end.alias("end"), pair["hit"].alias("hit")))).alias("out"))

    pairs = F.zip_with(F.slice(pieces, 1, F.size(found)), found, lambda p, h: F.struct(p.alias("piece"), h.alias("hit")))
    none = F.expr("cast(array() as array<struct<start:int,end:int,hit:string>>)")
    return F.when(F.size(found) > 0, F.aggregate(pairs, empty, step)["out"]).otherwise(none)


def hot_span(candidate: Column, width: int = WINDOW) -> Column:
    """(first, last) places of the hot windows of one candidate; first is null where none is hot."""
    table = F.array(*(F.lit(millionths(c)) for c in range(width + 1)))
    limit = F.lit(None).cast("int")
    for whole, parts, bits in reversed(list(CLASSES.values())):
        fits = candidate.rlike(whole)
        for p in parts:
            fits = fits & candidate.rlike(p)
        limit = F.when(fits, F.lit(most_sum(bits, width))).otherwise(limit)
    allowed = F.lit(False)
    for p in ALLOWED:
        allowed = allowed | candidate.rlike(p)
    codes = F.transform(F.split(candidate, ""), lambda c: F.instr(F.lit(ALPHABET), c) - 1)

    def add(acc: Column, i: Column) -> Column:
        """Characters codes[i] enters, codes[i - width] leaves."""
        new, old = F.get(acc["codes"], i), F.when(i >= width, F.get(acc["codes"], i - width)).otherwise(F.lit(-1))
        c_new, c_old = F.get(acc["counts"], new), F.get(acc["counts"], F.greatest(old, F.lit(0)))
        change = F.get(table, c_new + 1) - F.get(table, c_new) - F.when(old >= 0, F.get(table, c_old) - F.get(table, c_old - 1)).otherwise(0)
        change = F.when(new == old, F.lit(0)).otherwise(change)
        total = acc["total"] + change
        counts = F.transform(acc["counts"], lambda v, j: v + F.when(j == new, 1).otherwise(0) - F.when(j == old, 1).otherwise(0))
        hot = (i >= width - 1) & (total <= acc["limit"])
        return F.struct(
            acc["codes"].alias("codes"),
            acc["limit"].alias("limit"),
            counts.alias("counts"),
            total.alias("total"),
            F.when(hot & acc["first"].isNull(), i - (width - 1)).otherwise(acc["first"]).alias("first"),
            F.when(hot, i + 1).otherwise(acc["last"]).alias("last"),
        )

    start = F.struct(
        codes.alias("codes"),
        limit.alias("limit"),
        F.array_repeat(F.lit(0), len(ALPHABET)).alias("counts"),
        F.lit(0).alias("total"),
        F.lit(None).cast("int").alias("first"),
        F.lit(None).cast("int").alias("last"),
    )
    run = F.aggregate(F.sequence(F.lit(0), F.length(candidate) - 1), start, add)
    return F.when(allowed | limit.isNull(), F.struct(F.lit(None).cast("int").alias("first"), F.lit(None).cast("int").alias("last"))).otherwise(F.struct(run["first"].alias("first"), run["last"].alias("last")))


def _kind(spans: Column, number: int) -> Column:
    return F.transform(spans, lambda s: F.struct(s["start"].alias("start"), F.lit(number).alias("kind"), s["end"].alias("end")))


def blanked(text: Column, base: Column) -> Column:
    """text with the spans of base and the allow-list's words as blanks, as long as before."""

    def step(acc: Column, s: Column) -> Column:
        at = F.greatest(acc["at"], s["start"])
        end = F.greatest(at, s["end"])
        return F.struct(end.alias("at"), F.concat(acc["out"], text.substr(acc["at"] + 1, at - acc["at"]), F.repeat(F.lit(" "), end - at)).alias("out"))

    done = F.aggregate(base, F.struct(F.lit(0).alias("at"), F.lit("").alias("out")), step)
    out = F.when(F.size(base) > 0, F.concat(done["out"], text.substr(done["at"] + 1, F.length(text)))).otherwise(text)
    for words in ALLOWED_WORDS:
        size = len(re.sub(r"\[(.).\]", r"\1", words))
        out = F.regexp_replace(out, words, " " * size)
    return out


def scan(docs: DataFrame, text: str = "text", name: str = "secret_spans", cut: bool = False) -> DataFrame:
    """All rows and columns of docs with a column of spans: array of (start, kind number, end), sorted.

    Kind numbers follow KINDS. With cut, candidates are what is left of the text
    without the patterns' spans and the allow-list's words.
    """
    t = "__scan_text"
    df = docs.withColumn(t, F.coalesce(F.col(text), F.lit("")))
    for key, pattern in (("assign", ASSIGN), ("access", ACCESS), ("hex", HEX)):
        df = df.withColumn(f"__{key}_hits", F.regexp_extract_all(F.col(t), F.lit(pattern), F.lit(0)))
    value = F.regexp_extract_all(F.col(t), F.lit(ASSIGN), F.lit(2))
    long_enough = F.when(F.size("__assign_hits") > 0, F.transform(value, lambda v: F.length(v) >= LEAST_VALUE))
    assign = spans_of(F.col(t), ASSIGN, F.col("__assign_hits"))
    assign = F.filter(F.zip_with(assign, F.coalesce(long_enough, F.expr("cast(array() as array<boolean>)")), lambda s, ok: F.when(ok, s)), lambda s: s.isNotNull())
    base = F.array_sort(F.concat(_kind(assign, 0), _kind(spans_of(F.col(t), ACCESS, F.col("__access_hits")), 1), _kind(spans_of(F.col(t), HEX, F.col("__hex_hits")), 2)))
    df = df.withColumn("__base", base)
    rest = t
    if cut:
        rest = "__scan_rest"
        df = df.withColumn(rest, blanked(F.col(t), F.col("__base")))
    df = df.withColumn("__cand_hits", F.regexp_extract_all(F.col(rest), F.lit(CANDIDATE), F.lit(0)))
    worth = F.exists(F.col("__cand_hits"), lambda c: c.rlike("[0-9]"))
    none = F.expr("cast(array() as array<struct<start:int,end:int,hit:string>>)")
    df = df.withColumn("__cand", F.when(worth, F.filter(spans_of(F.col(rest), CANDIDATE, F.col("__cand_hits")), lambda s: s["hit"].rlike("[0-9]"))).otherwise(none))
    clear = F.filter(F.col("__cand"), lambda c: ~F.exists(F.col("__base"), lambda b: (b["start"] < c["end"]) & (c["start"] < b["end"])))
    hot = F.filter(F.transform(clear, lambda c: F.struct(c["start"].alias("at"), hot_span(c["hit"]).alias("h"))), lambda c: c["h"]["first"].isNotNull())
    added = F.transform(hot, lambda c: F.struct((c["at"] + c["h"]["first"]).alias("start"), F.lit(3).alias("kind"), (c["at"] + c["h"]["last"]).alias("end")))
    df = df.withColumn(name, F.array_sort(F.concat(F.col("__base"), added)))
    return df.drop(t, "__scan_rest", "__assign_hits", "__access_hits", "__hex_hits", "__cand_hits", "__base", "__cand")


def joined(spans: Column) -> Column:
    """kind:start:end of each span, comma-joined."""
    kinds = F.array(*(F.lit(k) for k in KINDS))
    return F.concat_ws(",", F.transform(spans, lambda s: F.concat_ws(":", F.get(kinds, s["kind"]), s["start"].cast("string"), s["end"].cast("string"))))


def digest(docs: DataFrame) -> DataFrame:
    """doc_id, counts of the pattern kinds, SHA-256 of their spans, and all spans."""
    df = scan(docs.select("doc_id", "text"))
    s = F.col("secret_spans")
    count = lambda k: F.size(F.filter(s, lambda x: x["kind"] == k)).cast("long")
    return df.select("doc_id", count(0).alias("n_assign"), count(1).alias("n_access"), count(2).alias("n_hex"), F.sha2(joined(F.filter(s, lambda x: x["kind"] < 3)), 256).alias("base_sha256"), joined(s).alias("spans"))


def redact(docs: DataFrame, text: str = "text", mark: str = "[REDACTED]") -> DataFrame:
    """docs with every span (overlapping ones joined) replaced by mark; a null text stays null, a text without spans is untouched."""
    df = scan(docs, text, "__spans", cut=True)

    def step(acc: Column, s: Column) -> Column:
        fresh = s["start"] >= acc["at"]
        out = F.when(fresh, F.concat(acc["out"], F.col(text).substr(acc["at"] + 1, s["start"] - acc["at"]), F.lit(mark))).otherwise(acc["out"])
        return F.struct(F.greatest(acc["at"], s["end"]).alias("at"), out.alias("out"))

    start = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))
    done = F.aggregate(F.col("__spans"), start, step)
    clean = F.concat(done["out"], F.col(text).substr(done["at"] + 1, F.length(text)))
    return df.withColumn(text, F.when(F.size("__spans") > 0, clean).otherwise(F.col(text))).drop("__spans")
