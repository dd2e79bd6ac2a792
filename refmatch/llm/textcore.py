"""Vectorised word and shingle kernels over blocks of UTF-8 text.

Everything works on byte arrays: all separators used by the operators are
ASCII, and no byte of a multi-byte UTF-8 character is below 0x80, so byte-level
splitting equals code-point splitting.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

U64 = np.uint64
#: Bytes of text that one step works on; a longer text makes a step of its own.
STEP_BYTES = 1 << 20
#: Seeds of the families of word fingerprints.
_SEEDS = (0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93)
#: Words above this length are hashed one by one, so that one of them does not make many rounds for all.
LONG_WORD = 256
_HEADS = np.array([(1 << (8 * n)) - 1 for n in range(9)], dtype=U64)


def _lut(word: np.ndarray) -> np.ndarray:
    return word.astype(np.bool_)


_code = np.arange(256)
#: Words are runs of anything but space and the controls 0x09 to 0x0D.
SPACED = _lut(~((_code == 0x20) | ((_code >= 0x09) & (_code <= 0x0D))))
#: Words are runs of ASCII letters, digits and anything outside ASCII.
ALNUM = _lut((_code >= 0x80) | ((_code >= 0x30) & (_code <= 0x39)) | ((_code >= 0x61) & (_code <= 0x7A)))
_LOWER = np.where((_code >= 65) & (_code <= 90), _code + 32, _code).astype(np.uint8)


def mix64(x: np.ndarray) -> np.ndarray:
    """Finalising bijection on unsigned 64-bit integers (new array)."""
    x = x ^ (x >> U64(33))
    x *= U64(0xFF51AFD7ED558CCD)
    x ^= x >> U64(33)
    x *= U64(0xC4CEB9FE1A85EC53)
    x ^= x >> U64(33)
    return x


@dataclass
class Words:
    """Words of a block of texts: byte spans in data; bounds[d]:bounds[d+1] are those of text d."""

    data: np.ndarray
    starts: np.ndarray
    ends: np.ndarray
    bounds: np.ndarray

    @property
    def counts(self) -> np.ndarray:
        return np.diff(self.bounds)

    def doc_of(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.bounds) - 1), self.counts)

    def hashes(self, which: int = 0) -> np.ndarray:
        """A 64-bit fingerprint of each word; which picks one of two families.

        A word is taken in eight bytes at a time, each mixed into what came
        before by a bijection that is not linear: words of up to eight bytes
        and one length never collide, others only by chance.
        """
        size = self.ends - self.starts
        out = mix64(U64(_SEEDS[which]) + size.astype(U64) * U64(0x9FB21C651E98DF25))
        # Eight bytes from every place on; the texts are followed by as many zeros.
        wide = np.ndarray((len(self.data),), dtype="<u8", buffer=self.padded(), strides=(1,))
        left = np.flatnonzero(size <= LONG_WORD)
        for at in range(0, LONG_WORD, 8):
            left = left[size[left] > at]
            if not len(left):
                break
            taken = wide[self.starts[left] + at] & _HEADS[np.minimum(size[left] - at, 8)]
            out[left] = mix64((out[left] ^ taken) + U64(0xA24BAED4963EE407))
        for i in np.flatnonzero(size > LONG_WORD).tolist():
            own = hashlib.blake2b(self.data[self.starts[i] : self.ends[i]].tobytes(), digest_size=8, salt=bytes([which]))
            out[i] = int.from_bytes(own.digest(), "little")
        return out

    def padded(self) -> bytes:
        return self.data.tobytes() + bytes(8)


def split_words(texts: list[bytes], table: np.ndarray = SPACED, lower: bool = False) -> Words:
    data = np.frombuffer(b" ".join([b"", *texts, b""]), dtype=np.uint8)
    if lower:
        data = _LOWER[data]
    offs = np.zeros(len(texts) + 1, dtype=np.int64)
    np.cumsum([len(t) + 1 for t in texts], out=offs[1:])
    mask = table[data]
    edges = np.flatnonzero(mask[1:] != mask[:-1]) + 1
    starts, ends = edges[0::2], edges[1::2]
    return Words(data, starts, ends, np.searchsorted(starts, offs + 1))


def text_bytes(column: pa.Array) -> list[bytes]:
    """The texts as UTF-8; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    return pc.fill_null(column, "").cast(pa.large_string()).cast(pa.large_binary()).to_pylist()


def steps(batch: pa.RecordBatch, text: str = "text", size: int = STEP_BYTES) -> Iterator[pa.RecordBatch]:
    """The batch in slices of about size bytes of text, so that memory does not follow the batch."""
    n = batch.num_rows
    if not n:
        return
    lens = pc.fill_null(pc.binary_length(batch.column(batch.schema.get_field_index(text))), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    total = np.cumsum(lens)
    at = 0
    while at < n:
        base = total[at - 1] if at else 0
        to = max(at + 1, int(np.searchsorted(total, base + size, side="right")))
        yield batch.slice(at, to - at)
        at = to


#: Factors of a window's words: unlike one another, not powers of one number, whose sums vanish on some sequences of words.
_COEF = mix64(np.arange(1, 65, dtype=U64) * U64(0xA24BAED4963EE407)) | U64(1)


def windows(hashes: np.ndarray, k: int, salt: int = 0) -> np.ndarray:
    """Fingerprints of every k consecutive words, without regard to text bounds (len - k + 1 of them)."""
    n = len(hashes) - k + 1
    if n <= 0:
        return np.zeros(0, dtype=U64)
    acc = hashes[:n] * _COEF[0]
    for i in range(1, k):
        acc += hashes[i : i + n] * _COEF[i]
    return mix64(acc ^ U64(salt))


def shingle_sets(w: Words, k: int, which: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """Distinct fingerprints of k-word shingles by text, sorted within it, and their bounds.

    A text of fewer than k words, but not none, has its whole word sequence as
    its only shingle; one without words has none.
    """
    h, counts = w.hashes(which), w.counts
    grams = windows(h, k)
    parts, sizes = [], np.zeros(len(counts), dtype=np.int64)
    for d, (a, n) in enumerate(zip(w.bounds[:-1].tolist(), counts.tolist(), strict=True)):
        if n >= k:
            s = np.sort(grams[a : a + n - k + 1])
            keep = np.ones(len(s), dtype=bool)
            np.not_equal(s[1:], s[:-1], out=keep[1:])
            s = s[keep]
        elif n:
            s = mix64((h[a : a + n] * _COEF[:n]).sum(keepdims=True) ^ U64(n))
        else:
            continue
        parts.append(s)
        sizes[d] = len(s)
    return np.concatenate(parts) if parts else np.zeros(0, dtype=U64), np.concatenate([[0], np.cumsum(sizes)])


def segment_sums(values: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """Sum of each segment; 0 for an empty one."""
    acc = np.zeros(len(values) + 1, dtype=values.dtype)
    np.cumsum(values, out=acc[1:])
    return acc[bounds[1:]] - acc[bounds[:-1]]
