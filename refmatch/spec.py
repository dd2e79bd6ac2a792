"""Settings of a lookup."""

from __future__ import annotations

import math
from dataclasses import dataclass, replace


@dataclass(frozen=True)
class MatchSpec:
    """How tuples are compared, indexed and looked up.

    h gram coordinates and, with with_token, the token itself form a signature.
    k = None asks for all matches of similarity c or more. bound is 'printed'
    (the published outsider bound, a tendency) or 'safe' (one that holds).
    adjust: what a floor on scores allows for edit similarity that grams miss
    ('affine' as published, 'safe' twice that); 'none' takes c for the floor of
    the score itself, which loses matches whose misspelt tokens share no gram.
    order: probes go heaviest first ('weight') or as the tuple has them ('as_is').
    """

    columns: tuple[str, ...] = ("a1", "a2", "a3", "a4")
    q: int = 4
    h: int = 2
    with_token: bool = True
    k: int | None = 1
    c: float = 0.0
    c_ins: float = 0.5
    stop_gram: int | None = 10_000
    delimiters: str = r"[ \t\r\n]+"
    weights: str = "idf"
    unknown: str = "mean_distinct"
    column_weights: tuple[float, ...] | None = None
    transposition: str | float | None = None
    bound: str = "printed"
    adjust: str = "affine"
    order: str = "weight"
    hash_family: str = "md5"
    seed: int = 0

    def __post_init__(self) -> None:
        if not 0 <= self.c_ins <= 1:
            raise ValueError("c_ins must lie between 0 and 1")
        if self.h < 0 or self.q < 1 or (self.h == 0 and not self.with_token):
            raise ValueError("a signature needs a gram coordinate or the token")
        if self.column_weights is not None and (len(self.column_weights) != len(self.columns) or abs(sum(self.column_weights) - 1) > 1e-9):
            raise ValueError("column weights must be one a column and sum to 1")

    def but(self, **changes: object) -> MatchSpec:
        return replace(self, **changes)

    @property
    def name(self) -> str:
        return f"Q+T_{self.h}" if self.with_token else f"Q_{self.h}"


#: The seven signature strategies that are compared.
STRATEGIES = tuple((f"{'qt' if t else 'q'}{h}", {"h": h, "with_token": t}) for h, t in ((1, False), (2, False), (3, False), (0, True), (1, True), (2, True), (3, True)))


def signature_size(delta: float, eps: float) -> int:
    """Coordinates after which the k nearest are found with probability 1 - eps."""
    return math.ceil(2 * delta**-2 * math.log(1 / eps))


def adjustment(q: int, m: int | None = None, mode: str = "printed") -> float:
    """What gram overlap may miss of edit similarity: 1 - 1/q; with a token length m, the printed and the corrected form of the lemma."""
    if m is None:
        return 1 - 1 / q
    return (1 - 1 / q) * (1 + 1 / m) if mode == "safe" else (1 - 1 / q) * (1 - 1 / m)


def score_floor_factor(spec: MatchSpec) -> float:
    """Least share of an input's weight that a candidate's score must reach."""
    if spec.adjust == "none":
        return spec.c
    d = adjustment(spec.q) if spec.adjust == "affine" else (1 - 1 / spec.q) * 2
    return max(0.0, spec.q / 2 * (spec.c - d))
