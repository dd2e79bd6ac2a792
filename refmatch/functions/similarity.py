"""Similarity of tuples as native column expressions.

Tuples come as arrays of (col, pos, token, w), ordered by column and position.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from refmatch.spec import MatchSpec

from .text import agreement, grams, jaccard, signature

INFINITE = 1e300


def norm_edit(a: Column, b: Column) -> Column:
    """Edit distance by the length of the longer string; two empty strings are equal."""
    longest = F.greatest(F.length(a), F.length(b))
    return F.when(longest == 0, 0.0).otherwise(F.levenshtein(a, b) / longest)


def of_column(tokens: Column, col: int) -> Column:
    return F.filter(tokens, lambda t: t["col"] == col)


def swap_cost(kind: str | float, w1: Column, w2: Column) -> Column:
    if kind == "avg":
        return (w1 + w2) / 2
    if kind in ("min", "max"):
        return (F.least if kind == "min" else F.greatest)(w1, w2)
    return F.lit(float(kind))


def transform_cost(a: Column, b: Column, c_ins: float = 0.5, transposition: str | float | None = None) -> Column:
    """Cheapest cost to turn tokens a of one column into b.

    Replacing costs the edit distance times the weight of the replaced token,
    inserting c_ins times the weight of the inserted one, deleting the whole
    weight; on wish two neighbours that stand in b in the other order may be
    swapped. Rows of the table are folded over a, cells over b.
    """
    start = F.aggregate(b, F.array(F.lit(0.0)), lambda row, t: F.concat(row, F.array(F.element_at(row, -1) + c_ins * t["w"])))

    def next_row(state: Column, x: Column, i: Column) -> Column:
        row = state["row"]

        def cell(done: Column, y: Column, j: Column) -> Column:
            # Cells are counted from 0; row has one more cell than b has tokens.
            best = F.least(F.get(row, j + 1) + x["w"], F.get(row, j) + norm_edit(x["token"], y["token"]) * x["w"], F.element_at(done, -1) + c_ins * y["w"])
            if transposition is None:
                return F.concat(done, F.array(best))
            x0, y0 = F.get(a, i - 1), F.get(b, j - 1)
            crossed = (i > 0) & (j > 0) & (x["token"] == y0["token"]) & (x0["token"] == y["token"])
            swap = F.get(state["before"], j - 1) + swap_cost(transposition, x0["w"], x["w"])
            return F.concat(done, F.array(F.when(crossed, F.least(best, swap)).otherwise(best)))

        made = F.aggregate(F.transform(b, lambda y, j: F.struct(y.alias("y"), j.alias("j"))), F.array(F.get(row, F.lit(0)) + x["w"]), lambda done, p: cell(done, p["y"], p["j"]))
        return F.struct(made.alias("row"), row.alias("before"))

    folded = F.aggregate(F.transform(a, lambda x, i: F.struct(x.alias("x"), i.alias("i"))), F.struct(start.alias("row"), start.alias("before")), lambda s, p: next_row(s, p["x"], p["i"]))
    weight = F.aggregate(a, F.lit(0.0), lambda s, t: s + t["w"])
    same = F.transform(a, lambda t: t["token"]) == F.transform(b, lambda t: t["token"])
    # Closed forms: equal columns, nothing to insert, nothing to delete, one token against one.
    x, y = F.get(a, F.lit(0)), F.get(b, F.lit(0))
    single = F.least(norm_edit(x["token"], y["token"]) * x["w"], x["w"] + c_ins * y["w"])
    return (
        F.when(same, 0.0)
        .when(F.size(b) == 0, weight)
        .when(F.size(a) == 0, F.element_at(start, -1))
        .when((F.size(a) == 1) & (F.size(b) == 1), single)
        .otherwise(F.element_at(folded["row"], -1))
    )


def tuple_cost(u: Column, v: Column, spec: MatchSpec) -> Column:
    total = F.lit(0.0)
    for i in range(1, len(spec.columns) + 1):
        total = total + transform_cost(of_column(u, i), of_column(v, i), spec.c_ins, spec.transposition)
    return total


def with_similarity(pairs: DataFrame, spec: MatchSpec, name: str = "similarity") -> DataFrame:
    """pairs (u, v, w_u, ...) with the similarity of u to v.

    The arrays of each column become columns of their own first: inside the
    folds they are then read, not filtered out again for every cell.
    """
    n = len(spec.columns)
    split = pairs.select("*", *(of_column(F.col("u"), i).alias(f"__u{i}") for i in range(1, n + 1)), *(of_column(F.col("v"), i).alias(f"__v{i}") for i in range(1, n + 1)))
    cost = F.lit(0.0)
    for i in range(1, n + 1):
        cost = cost + transform_cost(F.col(f"__u{i}"), F.col(f"__v{i}"), spec.c_ins, spec.transposition)
    made = split.select(*pairs.columns, cost.alias("__cost"))
    return made.select(*pairs.columns, F.col("__cost").alias("cost"), similarity_of(F.col("__cost"), F.col("w_u")).alias(name))


def similarity_of(cost: Column, w_u: Column) -> Column:
    """1 - cost / weight, not below 0. Without weight: 1 if nothing is to be done, else 0."""
    return F.when(w_u > 0, F.lit(1.0) - F.least(cost / w_u, F.lit(1.0))).otherwise(F.when(cost == 0, 1.0).otherwise(0.0))


def _lacking(a: Column, b: Column) -> Column:
    return F.filter(a, lambda t: ~F.exists(b, lambda s: s["token"] == t["token"]))


def cheap_cost_floor(u: Column, v: Column, spec: MatchSpec) -> Column:
    """A cost that no transformation goes below: tokens of v that u lacks must be inserted or got by replacing one that v lacks."""
    total = F.lit(0.0)
    for i in range(1, len(spec.columns) + 1):
        a, b = of_column(u, i), of_column(v, i)
        left = _lacking(a, b)
        # Each such token is deleted (w) or replaced (at least w / longest token).
        longest = F.greatest(F.coalesce(F.array_max(F.transform(a, lambda t: F.length(t["token"]))), F.lit(1)), F.coalesce(F.array_max(F.transform(b, lambda t: F.length(t["token"]))), F.lit(1)))
        floor_ = F.aggregate(left, F.lit(0.0), lambda s, t: s + t["w"]) / longest
        total = total + (floor_ if spec.transposition is None else F.least(floor_, F.lit(0.0)))
    return total


# --- order-free bounds ---------------------------------------------------------


def _best_partner(u: Column, v: Column, w_u: Column, spec: MatchSpec, factor) -> Column:  # noqa: ANN001
    def term(t: Column) -> Column:
        partners = F.transform(F.filter(v, lambda r: r["col"] == t["col"]), lambda r: factor(t, r))
        return t["w"] * F.coalesce(F.array_max(partners), F.lit(0.0))

    return F.when(w_u > 0, F.aggregate(F.transform(u, term), F.lit(0.0), lambda s, x: s + x) / w_u).otherwise(0.0)


def gram_bound(u: Column, v: Column, w_u: Column, spec: MatchSpec, capped: bool = True) -> Column:
    """Weighted mean over u's tokens of 2/q times the best signature agreement, plus what grams may miss."""
    d = 1 - 1 / spec.q

    def factor(t: Column, r: Column) -> Column:
        extra = F.lit(d) if spec.bound == "printed" else F.lit(d) * (F.lit(1.0) + F.lit(1.0) / F.length(t["token"]))
        value = F.lit(2.0 / spec.q) * agreement(signature(t["token"], spec), signature(r["token"], spec)) + extra
        return F.least(value, F.lit(1.0)) if capped else value

    return _best_partner(u, v, w_u, spec, factor)


def gram_token_bound(u: Column, v: Column, w_u: Column, spec: MatchSpec) -> Column:
    """Like gram_bound, with half for an equal token and half for signature agreement in the agreement's place."""

    def factor(t: Column, r: Column) -> Column:
        both = F.when(t["token"] == r["token"], 0.5).otherwise(0.0) + 0.5 * agreement(signature(t["token"], spec), signature(r["token"], spec))
        return F.lit(2.0 / spec.q) * both + (1 - 1 / spec.q)

    return _best_partner(u, v, w_u, spec, factor)


def token_edit_bound(u: Column, v: Column, w_u: Column, spec: MatchSpec) -> Column:
    """Best partner by edit distance, whatever the order, insertions free."""
    return _best_partner(u, v, w_u, spec, lambda t, r: F.lit(1.0) - norm_edit(t["token"], r["token"]))


def gram_jaccard_bound(u: Column, v: Column, w_u: Column, spec: MatchSpec) -> Column:
    """Best partner by the Jaccard similarity of the gram sets."""
    d = 1 - 1 / spec.q
    return _best_partner(u, v, w_u, spec, lambda t, r: F.lit(2.0 / spec.q) * jaccard(grams(t["token"], spec.q), grams(r["token"], spec.q)) + d)


# --- plain edit similarities -----------------------------------------------------


def edit_string(u: list[Column], v: list[Column]) -> Column:
    """Columns joined by a space, lower-cased, compared as one string."""
    return F.lit(1.0) - norm_edit(F.lower(F.concat_ws(" ", *u)), F.lower(F.concat_ws(" ", *v)))


def edit_columns(u: list[Column], v: list[Column]) -> Column:
    """Edit operations summed over the columns, by the length of the longer tuple."""
    low = lambda c: F.lower(F.coalesce(c, F.lit("")))
    ops = sum((F.levenshtein(low(a), low(b)) for a, b in zip(u, v, strict=True)), F.lit(0))
    size = lambda t: sum((F.length(low(c)) for c in t), F.lit(0))
    longest = F.greatest(size(u), size(v))
    return F.when(longest == 0, 1.0).otherwise(F.lit(1.0) - ops / longest)


def edit_tokens(u: Column, v: Column) -> Column:
    """Tokens paired by position in the whole tuple; a missing partner costs its length."""
    pairs = F.zip_with(u, v, lambda a, b: F.levenshtein(F.coalesce(a["token"], F.lit("")), F.coalesce(b["token"], F.lit(""))))
    ops = F.aggregate(pairs, F.lit(0), lambda s, x: s + x)
    size = lambda t: F.aggregate(t, F.lit(0), lambda s, x: s + F.length(x["token"]))
    longest = F.greatest(size(u), size(v))
    return F.when(longest == 0, 1.0).otherwise(F.greatest(F.lit(0.0), F.lit(1.0) - ops / longest))
