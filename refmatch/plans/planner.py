"""Choice of the way to look up, from sizes."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame

from refmatch.operators.lookup import BROADCAST_ROWS, Store, early_stop_lookup, scan_lookup, score_lookup

#: Inputs from which building an index pays against scanning, as a share of what one scan costs.
BREAK_EVEN_INPUTS = 10


@dataclass(frozen=True)
class Sizes:
    inputs: int
    tuples: int
    indexed: bool


def choose_method(s: Sizes, c: float = 0.0) -> str:
    """'scan' for a few inputs without an index; else early stop, or the plain scored lookup where the floor already cuts candidates."""
    if not s.indexed and s.inputs <= BREAK_EVEN_INPUTS:
        return "scan"
    return "score" if c >= 0.75 else "early_stop"


def choose_join(rows: int) -> str:
    return "broadcast" if rows <= BROADCAST_ROWS else "shuffle"


def lookup(inputs: DataFrame, store: Store, method: str = "auto") -> DataFrame:
    """matches (input_id, rnk, tid, similarity) by the method named, or by the one that the sizes ask for."""
    if method == "auto":
        method = choose_method(Sizes(inputs.count(), store.ref.count(), store.index is not None), store.spec.c)
    return {"scan": scan_lookup, "score": score_lookup, "early_stop": early_stop_lookup}[method](inputs, store)
