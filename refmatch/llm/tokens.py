"""Token counts of a word-level BPE vocabulary by rank-synchronous merging of ragged arrays.

A text is cut at the vocabulary's added tokens (one token each), normalised and
split into pre-tokens as the vocabulary file asks. The distinct pre-tokens of a
block that have not been met before lie end to end in one array of symbol
numbers. In each round every pre-token finds the lowest rank among its adjacent
pairs and all its pairs of that rank are merged at once, from the left where
they overlap; pre-tokens without a mergeable pair leave. What survives of each
is its number of tokens. A pre-token of over LONG bytes goes through the same
rounds alone, and a round touches only the places of its pair and their
neighbours, so that a giant word costs little more than its length.

A null text counts as empty: no bytes, no tokens. Rows are counted one by one,
repeated ones too; texts are counted whole, however long. A vocabulary file that
asks for other steps than those written here is refused.
"""

from __future__ import annotations

import heapq
import json
import unicodedata
from collections.abc import Callable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .shared import map_rows
from .textcore import steps

LIMIT = 2048
#: Entries of a worker's memory of counted pre-tokens; it is emptied when full, which changes no result.
REMEMBERED = 300_000
#: Bytes above which a pre-token is merged alone.
LONG = 4096

# The steps that the vocabulary file asks for, their pattern, and Unicode's white space.
NORMALIZER = {"type": "Sequence", "normalizers": [{"type": "NFC"}, {"type": "Replace", "pattern": {"Regex": r"\s+"}, "content": " "}, {"type": "Lowercase"}]}
SPLIT = {"type": "Split", "pattern": {"Regex": r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"}, "behavior": "Removed", "invert": True}
BYTE_LEVEL = {"type": "ByteLevel", "add_prefix_space": False, "use_regex": False}
PLAIN = ("dropout", "unk_token", "continuing_subword_prefix", "fuse_unk", "byte_fallback", "ignore_merges")
PIECES = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\p{White_Space}\p{L}\p{N}]+")
SPACES = regex.compile(r"\p{White_Space}+")


def byte_characters() -> list[str]:
    """The character that stands for each byte: itself if printable in Latin-1, else the next one from 256 on."""
    shown = {*range(33, 127), *range(161, 173), *range(174, 256)}
    out, spare = [], 256
    for b in range(256):
        out.append(chr(b) if b in shown else chr(spare))
        spare += b not in shown
    return out


def lowered(text: str) -> str:
    """Lower case character by character: a capital sigma has one form wherever it stands."""
    return text.replace("Σ", "σ").lower()


def check_steps(spec: dict) -> None:
    """Raises ValueError unless the file asks for the steps that Counter takes."""
    pre = (spec.get("pre_tokenizer") or {}).get("pretokenizers") or []
    model = spec["model"]
    plain = model["type"] == "BPE" and not any(model.get(k) for k in PLAIN)
    same = spec.get("normalizer") == NORMALIZER and len(pre) == 2 and pre[0] == SPLIT and BYTE_LEVEL.items() <= pre[1].items()
    added = all(t["content"].startswith("<|") and not (t["normalized"] or t["lstrip"] or t["rstrip"] or t["single_word"]) for t in spec["added_tokens"])
    if not (plain and same and added):
        raise ValueError("the vocabulary file asks for steps of normalising, splitting or merging that are not supported")


class Counter:
    """Counts tokens under one vocabulary file."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        check_steps(spec)
        model = spec["model"]
        vocab, end = model["vocab"], model["end_of_word_suffix"] or ""
        chars = byte_characters()
        self.inner = np.array([vocab[c] for c in chars], dtype=np.int64)
        self.last = np.array([vocab[c + end] for c in chars], dtype=np.int64)
        pairs = [m.split(" ") if isinstance(m, str) else m for m in model["merges"]]
        keys = np.array([vocab[a] << 20 | vocab[b] for a, b in pairs], dtype=np.int64)
        made = np.array([vocab[a + b] for a, b in pairs], dtype=np.int64)
        self.pair = keys
        order = np.argsort(keys, kind="stable")
        self.keys, self.ranks, self.made = keys[order], order.astype(np.int64), made
        added = [t["content"] for t in spec["added_tokens"]]
        self.added = regex.compile("|".join(regex.escape(t) for t in sorted(added, key=len, reverse=True))) if added else None
        self.known: dict[str, int] = {}

    def merged_alone(self, word: bytes) -> int:
        """Symbols that survive in one long word. Places wait by the rank of the pair that begins there."""
        n = len(word)
        data = np.frombuffer(word, dtype=np.uint8)
        sym = self.inner[data]
        sym[-1] = self.last[data[-1]]
        before, after = np.arange(-1, n - 1), np.arange(1, n + 1)
        waiting: dict[int, list[np.ndarray]] = {}
        ranks: list[int] = []

        def await_(places: np.ndarray) -> None:
            places = places[(places >= 0) & (after[places] < n)]
            key = sym[places] << 20 | sym[after[places]]
            at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
            found = self.keys[at] == key
            places, rank = places[found], self.ranks[at[found]]
            order = np.argsort(rank, kind="stable")
            own, first = np.unique(rank[order], return_index=True)
            for r, group in zip(own.tolist(), np.split(places[order], first[1:]), strict=False):
                if r not in waiting:
                    heapq.heappush(ranks, r)
                waiting.setdefault(r, []).append(group)

        left = n
        await_(np.arange(n - 1))
        while ranks:
            rank = heapq.heappop(ranks)
            places = np.unique(np.concatenate(waiting.pop(rank)))
            # Places whose pair has changed since they were noted drop out.
            places = places[(sym[places] >= 0) & (after[places] < n)]
            places = places[sym[places] << 20 | sym[after[places]] == self.pair[rank]]
            if not len(places):
                continue
            fresh = np.concatenate([[True], after[places[:-1]] != places[1:]])
            run_start = np.maximum.accumulate(np.where(fresh, np.arange(len(places)), 0))
            places = places[(np.arange(len(places)) - run_start) % 2 == 0]
            gone = after[places]
            sym[places], sym[gone] = self.made[rank], -1
            beyond = after[gone]
            after[places] = beyond
            before[beyond[beyond < n]] = places[beyond < n]
            left -= len(places)
            await_(np.unique(np.concatenate([before[places], places])))
        return left

    def merged(self, words: list[bytes]) -> np.ndarray:
        """Symbols that survive in each of the words (none of them empty)."""
        none = np.int64(len(self.ranks))
        data = np.frombuffer(b"".join(words), dtype=np.uint8)
        sizes = np.array([len(w) for w in words], dtype=np.int64)
        ends = np.cumsum(sizes)
        sym = self.inner[data]
        sym[ends - 1] = self.last[data[ends - 1]]
        out, seq = sizes.copy(), np.repeat(np.arange(len(words)), sizes)
        while len(sym) > 1:
            key = sym[:-1] << 20 | sym[1:]
            at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
            rank = np.where((self.keys[at] == key) & (seq[:-1] == seq[1:]), self.ranks[at], none)
            first = np.flatnonzero(np.concatenate([[True], seq[1:] != seq[:-1]]))
            low = np.minimum.reduceat(np.concatenate([rank, [none]]), first)
            lows = np.repeat(low, np.diff(np.concatenate([first, [len(seq)]])))
            hit = (rank == lows[:-1]) & (rank < none)
            # In a run of overlapping pairs every second one merges, from the left.
            places = np.flatnonzero(hit)
            if len(places) > 1 and (np.diff(places) == 1).any():
                fresh = np.concatenate([[True], np.diff(places) != 1])
                run_start = np.maximum.accumulate(np.where(fresh, np.arange(len(places)), 0))
                places = places[(np.arange(len(places)) - run_start) % 2 == 0]
            sym[places] = self.made[rank[places]]
            stay = np.ones(len(sym), dtype=bool)
            stay[places + 1] = False
            out -= np.bincount(seq[places], minlength=len(out))
            stay &= lows < none
            sym, seq = sym[stay], seq[stay]
        return out

    def pieces(self, text: str) -> list[str]:
        return PIECES.findall(lowered(SPACES.sub(" ", unicodedata.normalize("NFC", text))))

    def count(self, texts: list[str]) -> list[int]:
        split, extra = [], []
        for t in texts:
            if self.added is not None and "<|" in t:
                parts = self.added.split(t)
                extra.append(len(parts) - 1)
                split.append([p for part in parts for p in self.pieces(part)])
            else:
                extra.append(0)
                split.append(self.pieces(t))
        if len(self.known) > REMEMBERED:
            self.known.clear()
        new = list(set().union(*split) - self.known.keys())
        data = [(p, p.encode()) for p in new]
        short = [(p, b) for p, b in data if len(b) <= LONG]
        if short:
            self.known.update(zip((p for p, _ in short), self.merged([b for _, b in short]).tolist(), strict=True))
        self.known.update((p, self.merged_alone(b)) for p, b in data if len(b) > LONG)
        get = self.known.__getitem__
        return [sum(map(get, s)) + e for s, e in zip(split, extra, strict=True)]


@lru_cache(maxsize=4)
def counter(path: str) -> Counter:
    return Counter(path)


def count_tokens(docs: DataFrame, path: str, keep: list[str], text: str = "text", name: str = "n_tokens") -> DataFrame:
    """Columns keep of docs with the number of tokens of the whole text. path: the vocabulary file, the same on every executor."""
    named = docs.select(*keep, F.col(text).alias("__text"))

    def make() -> Callable:
        def step(batch: pa.RecordBatch) -> Iterator[tuple[pa.RecordBatch, list]]:
            own = counter(path)
            for part in steps(batch, "__text"):
                yield part, [own.count([t or "" for t in part.column(part.schema.get_field_index("__text")).to_pylist()])]

        return step

    return map_rows(named, keep, [(name, T.LongType(), pa.int64())], make)


def digest(docs: DataFrame, path: str) -> DataFrame:
    sized = docs.select("doc_id", "text", F.coalesce(F.octet_length("text"), F.lit(0)).cast("long").alias("n_bytes"))
    out = count_tokens(sized, path, ["doc_id", "n_bytes"])
    return out.select("doc_id", "n_bytes", "n_tokens", (F.col("n_tokens") > LIMIT).alias("over_limit"))
