"""Tokens, grams and signatures as native column expressions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from refmatch.spec import MatchSpec


def tokenize(value: Column, delimiters: str = r"[ \t\r\n]+", repeats: str = "first") -> Column:
    """Lower-case tokens in order; null gives none. repeats: 'first' keeps the first of equal tokens, 'keep' all."""
    tokens = F.filter(F.split(F.lower(F.coalesce(value, F.lit(""))), delimiters), lambda t: t != "")
    return F.array_distinct(tokens) if repeats == "first" else tokens


def token_table(df: DataFrame, spec: MatchSpec, id_col: str = "tid") -> DataFrame:
    """(id, col, pos, token): a row for each token, with the number of its column from 1."""
    parts = F.array(*(F.struct(F.lit(i + 1).alias("col"), tokenize(F.col(c), spec.delimiters).alias("tokens")) for i, c in enumerate(spec.columns)))
    rows = df.select(F.col(id_col).alias("id"), F.inline(parts))
    return rows.select("id", "col", F.posexplode("tokens").alias("pos", "token")).select("id", "col", (F.col("pos") + 1).alias("pos"), "token")


def grams(token: Column, q: int) -> Column:
    """Set of the q-character substrings; a token of up to q characters is its own only gram."""
    n = F.length(token)
    return F.when(n <= q, F.array(token)).otherwise(F.array_distinct(F.transform(F.sequence(F.lit(1), F.greatest(n - q + 1, F.lit(1))), lambda i: token.substr(i, F.lit(q)))))


def jaccard(a: Column, b: Column) -> Column:
    union = F.size(F.array_union(a, b))
    return F.when(union == 0, 1.0).otherwise(F.size(F.array_intersect(a, b)) / union)


def rank_key(gram: Column, coord: int, spec: MatchSpec) -> Column:
    """Order of grams under the coordinate's hash function."""
    label = str(coord) if spec.seed == 0 else f"{spec.seed}/{coord}"
    if spec.hash_family == "md5":
        return F.md5(F.concat(F.lit(f"{label}:"), gram).cast("binary"))
    return F.xxhash64(F.lit(label), gram)


def signature(token: Column, spec: MatchSpec) -> Column:
    """Gram of the least key for each coordinate; one entry for a short token."""
    own = grams(token, spec.q)
    if spec.h == 0:
        return F.expr("cast(array() as array<string>)")

    def least(j: int) -> Column:
        return F.array_min(F.transform(own, lambda g: F.struct(rank_key(g, j, spec).alias("k"), g.alias("g"))))["g"]

    return F.when(F.length(token) <= spec.q, F.array(token)).otherwise(F.array(*(least(j) for j in range(1, spec.h + 1))))


def signature_rows(token: Column, spec: MatchSpec) -> Column:
    """Array of (coord, gram, share); coordinate 0 is the token. The token takes half of the weight beside grams, all of it alone."""
    sig = signature(token, spec)
    part = 0.5 if spec.with_token else 1.0
    rows = F.transform(sig, lambda g, i: F.struct((i + 1).alias("coord"), g.alias("gram"), (F.lit(part) / F.size(sig)).alias("share")))
    if not spec.with_token:
        return rows
    whole = F.array(F.struct(F.lit(0).alias("coord"), token.alias("gram"), F.lit(1.0 if spec.h == 0 else 0.5).alias("share")))
    return whole if spec.h == 0 else F.concat(whole, rows)


def agreement(a: Column, b: Column) -> Column:
    """Share of the coordinates of signature a in which b agrees."""
    same = F.aggregate(F.zip_with(a, b, lambda x, y: F.when(x == y, 1).otherwise(0)), F.lit(0), lambda s, x: s + F.coalesce(x, F.lit(0)))
    return same / F.size(a)
