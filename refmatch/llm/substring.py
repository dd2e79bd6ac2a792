"""Removal of word passages that an earlier document has, by super-k-mer partitioning.

A window is SIZE consecutive words. Its minimiser is the least fingerprint of
the PART-word pieces in it; consecutive windows with one minimiser travel as
one string (a super-k-mer) to the minimiser's bucket, packed with others into a
compressed block, so that equal windows meet and text is shipped about three
times instead of SIZE times. A bucket sorts its windows by a fingerprint and
compares those that agree in it word for word, every word under a code that no
other word has, so windows are equal if and only if their words are. Windows
that a smaller doc_id has are sent back, packed, to the document's partition,
where the words that they cover go.

Partitions and buckets are as many as the size of the input asks for. A bucket
is worked on in chunks of BUCKET_WINDOWS windows as they arrive; between chunks
it holds one entry for each distinct window, with the places of the least
doc_id so far, which go if a smaller one turns up. So a passage that a large
part of the documents has costs its bucket time for each of them, but no memory.

Null texts have no words. Rows with a null doc_id have no place in the order of
ids: they keep all their words and take none from others. Equal rows stay as
they are; rows of one doc_id with different texts are judged apart.
"""

from __future__ import annotations

import math
import struct
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from refmatch.shipping import map_arrow

from .shared import input_bytes
from .textcore import STEP_BYTES, U64, Words, mix64, split_words, steps, text_bytes, windows

SIZE = 13
PART = 3
#: Text whose super-k-mers are packed together before they are sent.
FLUSH_BYTES = 4 << 20
BUCKET_WINDOWS = 2_000_000
#: Bytes of input, as the plan estimates them, that a partition and a bucket are meant for.
PART_BYTES, BUCKET_BYTES = 128 << 20, 4 << 20
_INTS = np.dtype(np.int64)


def _pack(arrays: list[np.ndarray], text: bytes = b"") -> bytes:
    """Arrays of int64 of one length, and text, compressed. The first array goes as differences, all by planes of bytes: ids in order take little room so."""
    head = struct.pack("<qq", len(arrays), len(arrays[0]))
    arrays = [np.diff(arrays[0], prepend=0), *arrays[1:]]
    planes = [np.ascontiguousarray(a, dtype=_INTS).view(np.uint8).reshape(-1, 8).T.tobytes() for a in arrays]
    return zstandard.ZstdCompressor(level=6).compress(head + b"".join(planes) + text)


def _unpack(block: bytes) -> tuple[list[np.ndarray], bytes]:
    raw = zstandard.ZstdDecompressor().decompress(block)
    k, n = struct.unpack_from("<qq", raw)
    planes = np.frombuffer(raw, dtype=np.uint8, count=8 * k * n, offset=16).reshape(k, 8, n)
    values = [np.ascontiguousarray(p.T).view(_INTS).ravel() for p in planes]
    return [np.cumsum(values[0]), *values[1:]], raw[16 + 8 * k * n :]


def _least_of_next(x: np.ndarray, width: int) -> np.ndarray:
    """Minimum of every width consecutive values."""
    have, span = x, 1
    while span * 2 <= width:
        have = np.minimum(have[: len(have) - span], have[span:])
        span *= 2
    return np.minimum(have[: len(have) - (width - span)], have[width - span :]) if width > span else have


def window_places(bounds: np.ndarray, size: int) -> np.ndarray:
    """First words of all windows that lie within one text."""
    n = np.maximum(np.diff(bounds) - size + 1, 0)
    return np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(bounds[:-1], n)


def super_kmers(texts: list[bytes], size: int, part: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, Callable[[int], bytes]]:
    """Text number, first word in it, count of windows and minimiser of each super-k-mer, and a getter of its string."""
    w = split_words(texts)
    at = window_places(w.bounds, size)
    none = np.zeros(0, dtype=np.int64)
    if not len(at):
        return none, none, none, none.astype(U64), lambda i: b""
    least = _least_of_next(windows(w.hashes(), part), size - part + 1)[at]
    fresh = np.ones(len(at), dtype=bool)
    fresh[1:] = (least[1:] != least[:-1]) | (at[1:] != at[:-1] + 1)
    # The last window of a text and the first of the next are never consecutive: a window has several words.
    heads = np.flatnonzero(fresh)
    first, count = at[heads], np.diff(np.append(heads, len(at)))
    doc = np.searchsorted(w.bounds, first, side="right") - 1
    data, starts, ends = w.data.tobytes(), w.starts, w.ends
    return doc, first - w.bounds[doc], count, least[heads], lambda i: data[starts[first[i]] : ends[first[i] + count[i] + size - 2]]


def _map_side(n_buckets: int, size: int, part: int) -> Callable:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for piece in steps(batch, "text", FLUSH_BYTES):
                ids, marks = (piece.column(i).to_numpy() for i in (0, 1))
                doc, place, count, least, string = super_kmers(text_bytes(piece.column(2)), size, part)
                if not len(doc):
                    continue
                bucket = (least % U64(n_buckets)).astype(np.int64)
                order = np.argsort(bucket, kind="stable")
                cuts = np.flatnonzero(np.diff(bucket[order])) + 1
                names, blocks = [], []
                for own in np.split(order, cuts):
                    text = b" ".join([string(i) for i in own.tolist()])
                    names.append(int(bucket[own[0]]))
                    blocks.append(_pack([ids[doc[own]], marks[doc[own]], place[own], count[own]], text))
                yield pa.RecordBatch.from_arrays([pa.array(names, pa.int32()), pa.array(blocks, pa.binary())], names=["bucket", "block"])

    return run


def word_codes(w: Words, numbers: dict[bytes, int]) -> np.ndarray:
    """A number for each word that no other word has: short words by their bytes and length, longer ones as numbers gives them out."""
    size = w.ends - w.starts
    raw = w.padded()
    wide = np.ndarray((len(w.data),), dtype="<u8", buffer=raw, strides=(1,))
    small = np.minimum(size, 7).astype(U64)
    out = (wide[w.starts] & ((U64(1) << (small * U64(8))) - U64(1))) | (small << U64(56))
    long = np.flatnonzero(size > 7)
    out[long] = [numbers.setdefault(raw[a:b], len(numbers)) for a, b in zip(w.starts[long].tolist(), w.ends[long].tolist(), strict=True)]
    out[long] |= U64(0xFF << 56)
    return out


def _sorted(fp: np.ndarray, word: Callable[[int, np.ndarray], np.ndarray], size: int) -> tuple[np.ndarray, np.ndarray]:
    """Order that brings equal windows together, and where in it another window begins. word(k, rows) gives the k-th words of windows."""
    order = np.argsort(fp, kind="stable")
    for keys in (None, range(size)):
        if keys is not None:  # unlike windows under one fingerprint: by the words themselves
            order = np.lexsort((*(word(k, np.arange(len(fp))) for k in keys), fp))
        fresh = np.ones(len(fp), dtype=bool)
        fresh[1:] = fp[order[1:]] != fp[order[:-1]]
        alike = np.flatnonzero(~fresh)
        unlike = np.zeros(len(alike), dtype=bool)
        for k in range(size):
            unlike |= word(k, order[alike]) != word(k, order[alike - 1])
        if not unlike.any():
            break
        fresh[alike[unlike]] = True
    return order, fresh


class _Chunk:
    """Windows of some blocks: fingerprint, words, doc_id, mark of the text and first word of each."""

    def __init__(self, blocks: list[bytes], size: int, numbers: dict[bytes, int]):
        self.size, self.n_words, made = size, 0, []
        heads, texts, held = [], [], 0
        for i, block in enumerate(blocks):
            arrays, text = _unpack(block)
            heads.append(arrays)
            texts.append(text)
            held += len(text)
            # Some blocks at a time: words take far more room than the codes and windows that stay.
            if held > STEP_BYTES or i == len(blocks) - 1:
                made.append(self._read(heads, texts, numbers))
                heads, texts, held = [], [], 0
        self.codes, self.at, self.fp, self.doc, self.mark, self.place = map(np.concatenate, zip(*made, strict=True))

    def _read(self, heads: list[list[np.ndarray]], texts: list[bytes], numbers: dict[bytes, int]) -> tuple[np.ndarray, ...]:
        ids, marks, place, count = (np.concatenate([h[i] for h in heads]) for i in range(4))
        codes = word_codes(split_words(texts), numbers)
        at = window_places(np.concatenate([[0], np.cumsum(count + self.size - 1)]), self.size)
        inner = np.arange(len(at)) + np.repeat(place - (np.cumsum(count) - count), count)
        first, self.n_words = self.n_words, self.n_words + len(codes)
        return codes, at + first, windows(mix64(codes), self.size)[at], np.repeat(ids, count), np.repeat(marks, count), inner

    def word(self, k: int, rows: np.ndarray) -> np.ndarray:
        return self.codes[self.at[rows] + k]

    def distinct(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """A window of each kind, the least doc_id of the kind, and each window's kind."""
        order, fresh = _sorted(self.fp, self.word, self.size)
        heads = np.flatnonzero(fresh)
        kind = np.empty(len(order), dtype=np.int64)
        kind[order] = np.cumsum(fresh) - 1
        return order[heads], np.minimum.reduceat(self.doc[order], heads), kind


class _Seen:
    """Distinct windows of the chunks so far, the least doc_id of each, and where that document has it."""

    def __init__(self, size: int):
        self.size, none = size, np.zeros(0, dtype=np.int64)
        self.fp, self.codes, self.least = none.astype(U64), np.zeros((size, 0), dtype=np.uint32), none
        self.kind, self.mark, self.place = none, none, none
        self.numbers: dict[int, int] = {}

    def add(self, c: _Chunk) -> list[tuple[np.ndarray, ...]]:
        """Takes in a chunk; gives (doc_id, mark, place) of the windows that are now known to go."""
        head, least, kind = c.distinct()
        own, which = np.unique(c.codes, return_inverse=True)  # numbers in a row take half the room of codes
        words = np.array([self.numbers.setdefault(x, len(self.numbers)) for x in own.tolist()], dtype=np.uint32)[which.ravel()]
        old = len(self.fp)
        fp = np.concatenate([self.fp, c.fp[head]])
        codes = np.empty((self.size, len(fp)), dtype=np.uint32)
        codes[:, :old] = self.codes
        for k in range(self.size):
            codes[k, old:] = words[c.at[head] + k]
        order, fresh = _sorted(fp, lambda k, rows: codes[k, rows], self.size)
        number = np.empty(len(order), dtype=np.int64)
        number[order] = np.cumsum(fresh) - 1
        first = np.flatnonzero(fresh)
        best = np.minimum.reduceat(np.concatenate([self.least, least])[order], first)
        had = number[self.kind]  # of the places that are held
        beaten = best[had] < self.least[self.kind]
        now = number[old + kind]
        goes = best[now] < c.doc
        out = [(self.least[self.kind[beaten]], self.mark[beaten], self.place[beaten]), (c.doc[goes], c.mark[goes], c.place[goes])]
        self.kind = np.concatenate([had[~beaten], now[~goes]])
        self.mark, self.place = np.concatenate([self.mark[~beaten], c.mark[~goes]]), np.concatenate([self.place[~beaten], c.place[~goes]])
        self.fp, self.codes, self.least = fp[order[first]], codes[:, order[first]], best
        return out


def _packed(doc: np.ndarray, mark: np.ndarray, place: np.ndarray, size: int, n_parts: int) -> Iterator[tuple[int, bytes]]:
    """Word ranges that these windows cover, packed by partition of the document."""
    if not len(doc):
        return
    fresh = np.ones(len(doc), dtype=bool)
    fresh[1:] = (doc[1:] != doc[:-1]) | (mark[1:] != mark[:-1]) | (place[1:] != place[:-1] + 1)
    heads = np.flatnonzero(fresh)
    lens = np.diff(np.append(heads, len(doc))) + size - 1
    doc, mark, place = doc[heads], mark[heads], place[heads]
    part = (doc ^ mark) % n_parts
    order = np.argsort(part, kind="stable")
    for rows in np.split(order, np.flatnonzero(np.diff(part[order])) + 1):
        yield int(part[rows[0]]), _pack([doc[rows], mark[rows], place[rows], place[rows] + lens[rows]])


def _bucket_side(n_parts: int, size: int, most: int) -> Callable:
    """Blocks come with those of a bucket together."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at: int | None = None
        waiting: list[bytes] = []
        held, numbers, seen = 0, {}, None

        def gone(last: bool) -> Iterator[pa.RecordBatch]:
            nonlocal waiting, held, seen
            if waiting:
                chunk, waiting, held = _Chunk(waiting, size, numbers), [], 0
                if last and seen is None:
                    _, least, kind = chunk.distinct()
                    goes = least[kind] < chunk.doc
                    found = [(chunk.doc[goes], chunk.mark[goes], chunk.place[goes])]
                else:
                    seen = seen or _Seen(size)
                    found = seen.add(chunk)
                for rows in found:
                    for part, block in _packed(*rows, size, n_parts):
                        yield pa.RecordBatch.from_arrays([pa.array([part], pa.int32()), pa.array([block], pa.binary())], names=["part", "block"])

        for batch in batches:
            for bucket, block in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if bucket != at:
                    yield from gone(True)
                    at, numbers, seen = bucket, {}, None
                elif held > 7 * most:  # about seven compressed bytes a window
                    yield from gone(False)
                waiting.append(block)
                held += len(block)
        yield from gone(True)

    return run


def _kept_side(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows come with the packed ranges of their partition first."""
    ranges: dict[tuple[int, int], list[tuple[int, int]]] = {}
    for batch in batches:
        col = {n: i for i, n in enumerate(batch.schema.names)}
        for piece in steps(batch, "text"):
            ids, marks, blocks = (piece.column(col[c]).to_pylist() for c in ("doc_id", "mark", "block"))
            out: list[list] = [[], [], [], []]
            for i, mark, block, text, role in zip(ids, marks, blocks, text_bytes(piece.column(col["text"])), piece.column(col["role"]).to_pylist(), strict=True):
                if role == 0:
                    for key_id, key_mark, a, b in np.stack(_unpack(block)[0], axis=1).tolist():
                        ranges.setdefault((key_id, key_mark), []).append((a, b))
                    continue
                words = text.split()
                n = len(words)
                gone = ranges.get((i, mark))
                if gone:
                    keep = bytearray(b"\x01") * n
                    for a, b in gone:
                        keep[a:b] = bytes(b - a)
                    words = [x for x, k in zip(words, keep, strict=True) if k]
                for o, v in zip(out, (i, n, n - len(words), b" ".join(words).decode()), strict=True):
                    o.append(v)
            yield pa.RecordBatch.from_arrays([pa.array(out[0], pa.int64()), pa.array(out[1], pa.int64()), pa.array(out[2], pa.int64()), pa.array(out[3], pa.string())], names=["doc_id", "n_words", "n_removed", "kept"])


def remove_repeats(docs: DataFrame, size: int = SIZE, part: int = PART, n_buckets: int | None = None, bucket_windows: int = BUCKET_WINDOWS) -> DataFrame:
    """doc_id, n_words, n_removed and kept (the words that stay, joined by one space) of every row of docs."""
    named = docs.select("doc_id", F.xxhash64("text").bitwiseAND(0x7FFFFFFF).alias("mark"), "text")
    total = input_bytes(docs.select("doc_id", "text"))
    n = max(int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")), min(math.ceil(total / PART_BYTES), 1 << 20))
    buckets = n_buckets or n * min(max(1, math.ceil(total / n / BUCKET_BYTES)), 1 << 10)
    blocks = map_arrow(named.filter("doc_id is not null and text is not null"), _map_side(buckets, size, part), "bucket int, block binary")
    dealt = blocks.repartitionById(n, F.pmod(F.col("bucket"), F.lit(n)))
    gone = map_arrow(dealt if buckets <= n else dealt.sortWithinPartitions("bucket"), _bucket_side(n, size, bucket_windows), "part int, block binary")
    to = F.coalesce(F.pmod(F.col("doc_id").bitwiseXOR(F.col("mark")), F.lit(n)), F.pmod(F.col("mark"), F.lit(n))).cast("int")
    rows = named.select(to.alias("part"), F.lit(1).alias("role"), "doc_id", "mark", F.coalesce("text", F.lit("")).alias("text"), F.lit(None).cast("binary").alias("block"))
    ranges = gone.select("part", F.lit(0).alias("role"), F.lit(None).cast("long").alias("doc_id"), F.lit(None).cast("long").alias("mark"), F.lit("").alias("text"), "block")
    both = ranges.unionByName(rows).repartitionById(n, F.col("part")).sortWithinPartitions("role")
    return map_arrow(both, _kept_side, "doc_id long, n_words long, n_removed long, kept string")


def digest(docs: DataFrame) -> DataFrame:
    out = remove_repeats(docs.select("doc_id", "text"))
    return out.select("doc_id", "n_words", "n_removed", F.sha2("kept", 256).alias("kept_sha256"))
