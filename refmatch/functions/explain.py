"""Edit scripts of matched pairs, for audits of a cleaning run."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from refmatch.shipping import ship
from refmatch.spec import MatchSpec


def edit_distance(a: str, b: str) -> int:
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, start=1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, start=1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


def swap_price(kind: str | float, w1: float, w2: float) -> float:
    named = {"avg": (w1 + w2) / 2, "min": min(w1, w2), "max": max(w1, w2)}
    return named[kind] if isinstance(kind, str) else float(kind)


def script(a: list[tuple[str, float]], b: list[tuple[str, float]], c_ins: float, transposition: str | float | None = None) -> list[tuple[str, str, str, float]]:
    """Cheapest (op, from, to, cost) steps that turn tokens a of one column into b; ties prefer keeping, then replacing, swapping neighbours last."""
    best: dict[tuple[int, int], tuple[float, tuple | None, tuple | None]] = {(0, 0): (0.0, None, None)}
    for i in range(len(a) + 1):
        for j in range(len(b) + 1):
            ways = []
            if i and j:
                d = edit_distance(a[i - 1][0], b[j - 1][0]) / max(len(a[i - 1][0]), len(b[j - 1][0]), 1) * a[i - 1][1]
                ways.append((best[i - 1, j - 1][0] + d, (i - 1, j - 1), ("keep" if a[i - 1][0] == b[j - 1][0] else "replace", a[i - 1][0], b[j - 1][0], d)))
            if i:
                ways.append((best[i - 1, j][0] + a[i - 1][1], (i - 1, j), ("delete", a[i - 1][0], "", a[i - 1][1])))
            if j:
                ways.append((best[i, j - 1][0] + c_ins * b[j - 1][1], (i, j - 1), ("insert", "", b[j - 1][0], c_ins * b[j - 1][1])))
            if transposition is not None and i > 1 and j > 1 and (a[i - 1][0], a[i - 2][0]) == (b[j - 2][0], b[j - 1][0]):
                price = swap_price(transposition, a[i - 2][1], a[i - 1][1])
                ways.append((best[i - 2, j - 2][0] + price, (i - 2, j - 2), ("swap", f"{a[i - 2][0]} {a[i - 1][0]}", f"{b[j - 2][0]} {b[j - 1][0]}", price)))
            if ways:
                best[i, j] = min(ways, key=lambda w: w[0])
    at, out = (len(a), len(b)), []
    while best[at][1] is not None:
        out.append(best[at][2])
        at = best[at][1]
    return out[::-1]


def explain_match(pairs: DataFrame, spec: MatchSpec) -> DataFrame:
    """input_id, tid, col, step, op, src, dst, cost for pairs (input_id, tid, u, v)."""
    ship(pairs.sparkSession)
    columns = range(1, len(spec.columns) + 1)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            rows = []
            for r in batch.itertuples():
                for col in columns:
                    a, b = ([(t["token"], t["w"]) for t in x if t["col"] == col] for x in (r.u, r.v))
                    rows += [(r.input_id, r.tid, col, n, *step) for n, step in enumerate(script(a, b, spec.c_ins, spec.transposition), start=1)]
            yield pd.DataFrame(rows, columns=["input_id", "tid", "col", "step", "op", "src", "dst", "cost"])

    return pairs.select("input_id", "tid", "u", "v").mapInPandas(run, "input_id long, tid long, col int, step int, op string, src string, dst string, cost double").select("*").withColumn("cost", F.round("cost", 9))
