"""Deterministic errors in clean tuples. Every choice is a hash of (seed, tuple, column, purpose), so any engine and any partitioning makes the same."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from refmatch.functions.text import tokenize
from refmatch.spec import MatchSpec

# Kinds of errors with their probabilities in the first and in other columns, and the error profiles.
KINDS = [(1, "spelling", 0.5, 0.4), (2, "abbreviation", 0.25, 0.25), (3, "missing", 0.0, 0.1), (4, "truncation", 0.1, 0.1), (5, "merge", 0.1, 0.1), (6, "transposition", 0.1, 0.05)]
PROFILES = {"S0": (0.90, 0.5, 0.5, 0.6), "D1": (0.90, 0.90, 0.90, 0.90), "D2": (0.80, 0.5, 0.5, 0.6), "D3": (0.70, 0.5, 0.5, 0.25)}
# Own profile: errors of every column but the first, for missing values alone.
PROFILES["M0"] = (0.0, 0.5, 0.5, 0.6)
ABBREVIATIONS = {
    "corporation": "corp", "company": "co", "incorporated": "inc", "limited": "ltd", "household": "hhld", "automobile": "auto", "machinery": "mach", "building": "bldg", "furniture": "furn",
    "economy": "econ", "standard": "std", "medium": "med", "large": "lg", "small": "sm", "widget": "wdgt", "america": "amer", "europe": "eur", "middle": "mid",
}


def cumulative(first: bool) -> list[tuple[int, float]]:
    """(kind, upper end of its stretch of [0, 1)); each column's probabilities are divided by their sum."""
    total, at, out = sum(k[2 if first else 3] for k in KINDS), 0.0, []
    for k in KINDS:
        at += k[2 if first else 3] / total
        out.append((k[0], round(at, 9)))
    return out


def uniform(seed: int, col: int, purpose: str, id_col: str = "tid") -> Column:
    digest = F.md5(F.concat_ws("|", F.lit(str(seed)), F.col(id_col).cast("string"), F.lit(str(col)), F.lit(purpose)).cast("binary"))
    return F.conv(F.substring(digest, 1, 8), 16, 10).cast("long") / F.lit(float(2**32))


def sample_seeds(ref: DataFrame, n: int, seed: int = 0) -> DataFrame:
    """n tuples in order of a hash of (seed, tid)."""
    return ref.orderBy(F.md5(F.concat_ws(":", F.lit(str(seed)), F.col("tid").cast("string")).cast("binary")), "tid").limit(n)


def _misspelt(t: Column, place: Column, op: Column, letter: Column) -> Column:
    size = F.length(t)
    p = F.floor(place * size).cast("int") + 1
    swap_at = F.least(p, size - 1)
    cut = lambda a, n: t.substr(a, n)
    one = F.lit(1)
    end = F.greatest(size, one)
    substituted = F.concat(cut(one, p - 1), letter, cut(p + 1, end))
    inserted = F.concat(cut(one, p - 1), letter, cut(p, end))
    deleted = F.concat(cut(one, p - 1), cut(p + 1, end))
    swapped = F.concat(cut(one, swap_at - 1), cut(swap_at + 1, one), cut(swap_at, one), cut(swap_at + 2, end))
    return F.when((op < 0.25) | ((size < 2) & (op >= 0.5)), substituted).when(op < 0.5, inserted).when(op < 0.75, deleted).otherwise(swapped)


def _abbreviated(t: Column) -> Column:
    known = F.create_map(*(F.lit(x) for pair in ABBREVIATIONS.items() for x in pair))
    return F.coalesce(F.try_element_at(known, t), F.concat(t.substr(1, 1), F.translate(t.substr(F.lit(2), F.length(t)), "aeiou", "")))


def frequent_places(seeds: DataFrame, freqs: DataFrame, spec: MatchSpec, seed: int) -> DataFrame:
    """(tid, col, place): a token of each column chosen in proportion to its frequency. freqs: col, token, freq."""
    parts = F.array(*(F.struct(F.lit(i + 1).alias("col"), tokenize(F.col(c), spec.delimiters, "keep").alias("tokens"), uniform(seed, i + 1, "pos").alias("u")) for i, c in enumerate(spec.columns)))
    rows = seeds.select("tid", F.inline(parts)).select("tid", "col", "u", F.posexplode("tokens").alias("p", "token")).join(freqs, ["col", "token"])
    by = Window.partitionBy("tid", "col")
    rows = rows.withColumn("upto", F.sum("freq").over(by.orderBy("p").rowsBetween(Window.unboundedPreceding, 0))).withColumn("total", F.sum("freq").over(by))
    return rows.filter(F.col("upto") > F.col("u") * F.col("total")).groupBy("tid", "col").agg((F.min("p") + 1).alias("place"))


DRAWS = ("pos", "kind", "hit", "letter", "char", "op")


def _drawn(name: str, i: int, spec: MatchSpec, seed: int) -> dict[str, Column]:
    """The column's tokens and the numbers drawn for it, as columns: what follows names them many times over."""
    return {f"__t{i}": tokenize(F.col(name), spec.delimiters, "keep")} | {f"__{what}{i}": uniform(seed, i, what) for what in DRAWS}


def _chosen(i: int, p: float, mode: str, only: int | None) -> dict[str, Column]:
    """Place of the token that an error meets, and the error's kind."""
    n = F.size(f"__t{i}")
    place = F.floor(F.col(f"__pos{i}") * n).cast("int") + 1
    if mode == "frequency":
        place = F.coalesce(F.try_element_at(F.col("__places"), F.lit(i)), place)
    kind = F.lit(6)
    for number, end in reversed(cumulative(i == 1)[:-1]):
        kind = F.when(F.col(f"__kind{i}") < end, F.lit(number)).otherwise(kind)
    kind = F.when((F.col(f"__hit{i}") < p) & (n > 0), F.lit(only) if only else kind).otherwise(0)
    return {f"__p{i}": place, f"__k{i}": kind}


def _value(name: str, i: int) -> Column:
    """The column with its error."""
    tokens, place, kind, char = (F.col(f"__{x}{i}") for x in ("t", "p", "k", "char"))
    n, plain, at, token = F.size(tokens), F.concat_ws(" ", tokens), F.least(place, F.size(tokens) - 1), F.get(tokens, place - 1)
    letter = F.char(F.lit(97) + F.floor(F.col(f"__letter{i}") * 26).cast("int"))

    def one_changed(new: Column) -> Column:
        return F.concat_ws(" ", F.transform(tokens, lambda t, j: F.when(j == place - 1, new).otherwise(t)))

    misspelt = one_changed(_misspelt(token, char, F.col(f"__op{i}"), letter))
    crossed = F.concat_ws(" ", F.transform(tokens, lambda t, j: F.when(j == at - 1, F.get(tokens, at)).when(j == at, F.get(tokens, at - 1)).otherwise(t)))
    shorter = F.greatest(F.lit(1), F.length(plain) - 1 - F.floor(char * 5).cast("int"))
    return (
        F.when(n == 0, F.col(name)).when((kind == 1) | ((kind == 6) & (n <= 1)), misspelt).when(kind == 2, one_changed(_abbreviated(token))).when(kind == 3, F.lit(None).cast("string"))
        .when(kind == 4, plain.substr(F.lit(1), shorter)).when(kind == 5, F.concat_ws("", tokens)).when(kind == 6, crossed).otherwise(plain)
    )


def inject_errors(seeds: DataFrame, profile: tuple[float, ...], spec: MatchSpec, mode: str = "uniform", seed: int = 0, freqs: DataFrame | None = None, only: int | None = None) -> DataFrame:
    """input_id, the dirty columns, seed_tid and kinds (for each column the error's kind, 0 for none).

    mode 'frequency' picks the token in proportion to freqs. only: a kind that every error has.
    """
    if mode == "frequency":
        places = frequent_places(seeds, freqs, spec, seed).groupBy("tid").agg(F.map_from_entries(F.collect_list(F.struct("col", "place"))).alias("__places"))
        seeds = seeds.join(places.withColumnRenamed("tid", "__t"), F.col("tid") == F.col("__t"), "left")
    names = list(enumerate(spec.columns, start=1))
    for step in (lambda i, c: _drawn(c, i, spec, seed), lambda i, c: _chosen(i, profile[i - 1], mode, only)):
        seeds = seeds.withColumns({k: v for i, c in names for k, v in step(i, c).items()})
    return seeds.select(F.col("tid").alias("input_id"), *(_value(c, i).alias(c) for i, c in names), F.col("tid").alias("seed_tid"), F.array(*(F.col(f"__k{i}") for i, _ in names)).alias("kinds"))
