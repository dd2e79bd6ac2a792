"""Near-duplicate documents by min-max hashing, confirmed on full shingle sets.

Each permutation of the shingle fingerprints (a multiplication by an odd number
modulo 2^64) is evaluated once and gives two signature entries, its minimum and
its maximum. Entries are cut into bands; texts that agree in a band share a
bucket. Texts with the same shingle set are one class and travel once.

Buckets are never expanded into all pairs. Each class is first compared with
the heads of its buckets, the classes that meet most others there (of a text
and its edited copies, as a rule the text itself); links make components. What
then still lies outside its head's component is compared with all classes under
that head, a block of them with a piece of those at a time, through differences from the head: with D(x) the
symmetric difference of x and the head, |x & y| follows exactly from |x|, |y|,
|D(x)|, |D(y)| and |D(x) & D(y)|, and the D of copies are short and share
little. So any two classes of a bucket end up compared or in one component, and
a group costs about one row for each member and block. Links are confirmed on
whole sets of fingerprints, never on signatures.

Null texts and texts without words have no shingles, are linked with nothing,
and stay. A null doc_id cannot be named: its row has a null component and
stays, though its text is linked like any other when it shares it with a named
row. Rows of one doc_id are one document, linked by any of its texts.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from refmatch.shipping import map_arrow

from .shared import map_rows, written
from .textcore import U64, mix64, segment_sums, shingle_sets, split_words, steps, text_bytes

BANDS, ROWS = 28, 4
#: Classes that one leader is compared with in one chunk.
CHUNK = 256
#: Classes outside their head's component that are held in memory at once, at least; more in groups of over BLOCK ** 2 / 64 classes.
BLOCK = 512
SKETCH_STEP = 1 << 19
#: A class of copies is large if it has more than one row in this many.
LARGE = 1000


def multipliers(n: int) -> np.ndarray:
    return mix64(np.arange(1, n + 1, dtype=U64) * U64(0x9E3779B97F4A7C15)) | U64(1)


def signatures(sets: np.ndarray, bounds: np.ndarray, bands: int, rows: int) -> np.ndarray:
    """Band fingerprints of each non-empty set (all sets must be non-empty): one permutation gives two entries."""
    first = bounds[:-1]
    acc = np.zeros((len(first), bands), dtype=U64)
    entries = bands * rows
    for j, m in enumerate(multipliers((entries + 1) // 2)):
        p = sets * m
        for i, best in ((2 * j, np.minimum), (2 * j + 1, np.maximum)):
            if i < entries:
                # Entries of one band come from different permutations.
                band = i % bands
                acc[:, band] = mix64(acc[:, band] ^ (best.reduceat(p, first) + U64(i)))
    return mix64(acc + np.arange(1, bands + 1, dtype=U64)[None, :] * U64(0xD1342543DE82EF95))


def sketches(docs: DataFrame, k: int, bands: int, rows: int) -> DataFrame:
    """doc_id, n_shingles, d1 and d2 (a 128-bit digest of the set), bands (null without shingles)."""
    named = docs.select("doc_id", F.col("text").alias("__text"))

    def make() -> Callable:
        def step(batch: pa.RecordBatch) -> Iterator[tuple[pa.RecordBatch, list]]:
            for part in steps(batch, "__text", SKETCH_STEP):
                sets, bounds = shingle_sets(split_words(text_bytes(part.column(part.schema.get_field_index("__text"))), lower=True), k)
                n = np.diff(bounds)
                some = np.flatnonzero(n)
                sig: list = [None] * len(n)
                if len(some):
                    values = signatures(sets, np.concatenate([bounds[some], bounds[-1:]]), bands, rows).view(np.int64)
                    for i, v in zip(some.tolist(), values, strict=True):
                        sig[i] = v
                d1 = segment_sums(mix64(sets + U64(1)), bounds).view(np.int64)
                d2 = segment_sums(mix64(sets ^ U64(0x5851F42D4C957F2D)), bounds).view(np.int64)
                yield part, [n, d1, d2, sig]

        return step

    added = [("n_shingles", T.LongType(), pa.int64()), ("d1", T.LongType(), pa.int64()), ("d2", T.LongType(), pa.int64()), ("bands", T.ArrayType(T.LongType()), pa.list_(pa.int64()))]
    return map_rows(named, ["doc_id"], added, make)


def full_sets(docs: DataFrame, k: int) -> DataFrame:
    """node (the doc_id) and its whole sorted set of fingerprints, as bytes."""
    named = docs.select(F.col("doc_id").alias("node"), F.col("text").alias("__text"))

    def make() -> Callable:
        def step(batch: pa.RecordBatch) -> Iterator[tuple[pa.RecordBatch, list]]:
            for part in steps(batch, "__text"):
                sets, bounds = shingle_sets(split_words(text_bytes(part.column(part.schema.get_field_index("__text"))), lower=True), k)
                yield part, [[sets[a:b].tobytes() for a, b in zip(bounds[:-1], bounds[1:], strict=True)]]

        return step

    return map_rows(named, ["node"], [("set", T.BinaryType(), pa.binary())], make)


def confirmed(pairs: DataFrame, sets: DataFrame, num: int, den: int) -> DataFrame:
    """Those pairs (a, b) whose sets agree: den * intersection >= num * union. A leader's set is sent once a chunk."""
    sized = pairs.groupBy("a").agg(F.count(F.lit(1)).alias("__n"))
    dealt = pairs.join(sized, "a").select("a", "b", F.pmod(F.xxhash64("b"), F.ceil(F.col("__n") / CHUNK).cast("int")).cast("int").alias("chunk"))
    members = dealt.join(sets, F.col("b") == F.col("node")).select("a", "chunk", F.lit(1).alias("role"), "b", "set")
    leaders = dealt.select("a", "chunk").distinct().join(sets, F.col("a") == F.col("node")).select("a", "chunk", F.lit(0).alias("role"), F.col("a").alias("b"), "set")
    rows = leaders.unionByName(members).repartition("a", "chunk").sortWithinPartitions("a", "chunk", "role")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, lead = None, np.zeros(0, dtype=U64)
        for batch in batches:
            left, right = [], []
            for a, chunk, role, b, own in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                values = np.frombuffer(own, dtype=U64)
                if role == 0:
                    # Rows of one doc_id with several texts: the union of their sets stands for it.
                    lead = values if at != (a, chunk) else np.union1d(lead, values)
                    at = (a, chunk)
                    continue
                if not len(lead) or num * max(len(lead), len(values)) > den * min(len(lead), len(values)):
                    continue
                place = np.minimum(np.searchsorted(lead, values), len(lead) - 1)
                common = int((lead[place] == values).sum())
                if den * common >= num * (len(lead) + len(values) - common):
                    left.append(a)
                    right.append(b)
            yield pa.RecordBatch.from_arrays([pa.array(left, pa.int64()), pa.array(right, pa.int64())], names=["a", "b"])

    return map_arrow(rows, run, "a long, b long")


class _Held:
    """Classes outside the head's component, as differences from the head, ready to be compared with any number of others."""

    def __init__(self, head: np.ndarray, rows: list[tuple[int, int, np.ndarray]]):
        self.head = head
        self.node = np.array([r[0] for r in rows], dtype=np.int64)
        self.comp = [r[1] for r in rows]
        self.size = np.array([len(r[2]) for r in rows], dtype=np.int64)
        diffs = [np.setxor1d(head, r[2], assume_unique=True) for r in rows]
        self.d_size = np.array([len(d) for d in diffs], dtype=np.int64)
        owner = np.repeat(np.arange(len(rows)), self.d_size)
        values = np.concatenate([*diffs, np.zeros(0, dtype=U64)])
        order = np.argsort(values, kind="stable")
        self.owner = owner[order]
        self.values, first = np.unique(values[order], return_index=True)
        self.bounds = np.append(first, len(order))
        self.root: dict[int, int] = {}

    def _find(self, c: int) -> int:
        while (up := self.root.get(c, c)) != c:
            c = up
        return c

    def links(self, node: int, comp: int, values: np.ndarray, num: int, den: int) -> list[int]:
        """Held classes that agree with this one, without those that a link found before has already joined to it."""
        d = np.setxor1d(self.head, values, assume_unique=True)
        at = np.minimum(np.searchsorted(self.values, d), max(len(self.values) - 1, 0))
        at = at[self.values[at] == d] if len(self.values) else at[:0]
        n = self.bounds[at + 1] - self.bounds[at]
        places = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(self.bounds[at], n)
        both = np.bincount(self.owner[places], minlength=len(self.node))
        common = (self.size + len(values) - (self.d_size + len(d) - 2 * both)) // 2
        out = []
        for i in np.flatnonzero((den * common >= num * (self.size + len(values) - common)) & (self.node != node)).tolist():
            a, b = self._find(self.comp[i]), self._find(comp)
            if a != b:
                self.root[a] = b
                out.append(int(self.node[i]))
        return out


def left_over(pairs: DataFrame, label: DataFrame, sets: DataFrame, num: int, den: int) -> DataFrame:
    """Links (a, b) between classes b under one head a of pairs that lie in different components."""
    known = label.select(F.col("node").alias("__node"), F.col("component").alias("__comp"))
    under = pairs.join(known, F.col("b") == F.col("__node"), "left").select("a", "b", F.coalesce("__comp", "b").alias("comp"))
    under = under.join(known, F.col("a") == F.col("__node"), "left").select("a", "b", "comp", (F.col("comp") != F.coalesce("__comp", "a")).alias("out"))
    sized = under.groupBy("a").agg(F.sum(F.col("out").cast("long")).alias("__out"), F.count(F.lit(1)).alias("__all")).filter("__out > 0 and __all > 1")
    # Held classes in blocks and all classes in pieces of like size: a task has one of each, and no family of copies is one task.
    size = F.greatest(F.lit(BLOCK), F.ceil(8 * F.sqrt("__all")))
    sized = sized.select(F.col("a").alias("__a"), F.ceil(F.col("__out") / size).cast("int").alias("blocks"), F.ceil(F.col("__all") / size).cast("int").alias("pieces"))
    under = written(under.join(sized, F.col("a") == F.col("__a")).select("a", "b", "comp", "out", "blocks", "pieces"), "under")
    dealt = lambda n, salt: F.pmod(F.xxhash64("b", F.lit(salt)), F.col(n)).cast("int")
    each = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1))
    held = under.filter("out").select("a", "b", "comp", "pieces", dealt("blocks", 1).alias("own"), each("pieces").alias("other")).select("a", (F.col("own") * F.col("pieces") + F.col("other")).alias("chunk"), F.lit(1).alias("role"), "b", "comp")
    spread = under.select("a", "b", "comp", "pieces", dealt("pieces", 2).alias("own"), each("blocks").alias("other")).select("a", (F.col("other") * F.col("pieces") + F.col("own")).alias("chunk"), F.lit(2).alias("role"), "b", "comp")
    heads = sized.select(F.col("__a").alias("a"), F.explode(F.sequence(F.lit(0), F.col("blocks") * F.col("pieces") - 1)).alias("chunk"), F.lit(0).alias("role"), F.col("__a").alias("b"), F.col("__a").alias("comp"))
    rows = heads.unionByName(held).unionByName(spread).join(sets, F.col("b") == F.col("node")).select("a", "chunk", "role", "b", "comp", "set")
    rows = rows.repartition("a", "chunk").sortWithinPartitions("a", "chunk", "role")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, lead, waiting, block = None, np.zeros(0, dtype=U64), [], None
        for batch in batches:
            left, right = [], []
            for a, chunk, role, b, comp, own in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                values = np.frombuffer(own, dtype=U64)
                if role == 0:
                    lead = values if at != (a, chunk) else np.union1d(lead, values)
                    at, waiting, block = (a, chunk), [], None
                elif role == 1:
                    waiting.append((b, comp, values))
                else:
                    if block is None:
                        block, waiting = _Held(lead, waiting), []
                    new = block.links(b, comp, values, num, den)
                    left += new
                    right += [b] * len(new)
            yield pa.RecordBatch.from_arrays([pa.array(left, pa.int64()), pa.array(right, pa.int64())], names=["a", "b"])

    return map_arrow(rows, run, "a long, b long")


def components(edges: DataFrame) -> DataFrame:
    """(node, component): smallest node reachable over edges (a, b). Alternates linking larger and smaller neighbours to the least one."""
    edges = written(edges.filter("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "edges")
    before = None
    while True:
        # Larger neighbours of a node are linked to the least of its neighbours and itself.
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("__a"), F.least("a", "m").alias("m"))
        edges = both.filter("b > a").join(least, F.col("a") == F.col("__a")).select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        # Smaller neighbours of a node, and the node, are linked to the least of them.
        edges = written(edges, "stars")
        least = edges.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("__a"), "m")
        small = edges.join(least, F.col("a") == F.col("__a")).select(F.col("b").alias("a"), F.col("m").alias("b")).filter("a <> b")
        edges = written(small.unionByName(least.select(F.col("__a").alias("a"), F.col("m").alias("b"))).distinct(), "stars")
        now = tuple(edges.agg(F.count(F.lit(1)), F.coalesce(F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")), F.lit(0))).first())
        if now == before:
            return edges.select(F.col("a").alias("node"), F.col("b").alias("component"))
        before = now


def links(docs: DataFrame, sketch: DataFrame, k: int, num: int, den: int) -> DataFrame | None:
    """(node, component) of the linked classes; nodes are the smallest doc_ids of the classes."""
    classes = sketch.filter("n_shingles > 0 and doc_id is not null").groupBy("d1", "d2", "n_shingles").agg(F.min_by("bands", "doc_id").alias("bands"), F.min("doc_id").alias("node"))
    rows = classes.select("node", F.explode("bands").alias("bucket"))
    shared = rows.groupBy("bucket").agg(F.count(F.lit(1)).alias("__size")).filter("__size > 1").select(F.col("bucket").alias("__b"), "__size")
    rows = written(rows.join(shared, F.col("bucket") == F.col("__b")).select("bucket", "node", "__size"), "buckets")
    # The class that meets most others comes first: of a text and its edited copies, the text itself.
    met = rows.groupBy("node").agg(F.sum("__size").alias("met")).withColumnRenamed("node", "__n")
    rows = rows.join(met, F.col("node") == F.col("__n")).select("bucket", "node", "met")
    active = rows.select(F.col("node").alias("__node")).distinct()
    sets = written(full_sets(docs.select("doc_id", "text").join(active, F.col("doc_id") == F.col("__node"), "left_semi"), k).distinct(), "sets")
    heads = rows.groupBy("bucket").agg(F.max(F.struct("met", (-F.col("node")).alias("back"))).alias("h")).select(F.col("bucket").alias("__b"), (-F.col("h.back")).alias("a"))
    pairs = written(rows.join(heads, F.col("bucket") == F.col("__b")).filter(F.col("node") != F.col("a")).select("a", F.col("node").alias("b")).distinct(), "pairs")
    edges = written(confirmed(pairs, sets, num, den), "links")
    label = components(edges)
    more = written(left_over(pairs, label, sets, num, den), "links")
    return label if more.isEmpty() else components(edges.unionByName(more))


def groups(docs: DataFrame, k: int = 5, num: int = 80, den: int = 100, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """doc_id, n_shingles, component_id and kept of every row of docs."""
    docs = docs.select("doc_id", "text")
    sketch = written(sketches(docs, k, bands, rows), "sketch")
    label = links(docs, sketch, k, num, den)
    classes = sketch.filter("n_shingles > 0").groupBy("d1", "d2", "n_shingles").agg(F.min("doc_id").alias("__node"), F.count(F.lit(1)).alias("__rows"))
    classes = classes.join(label.withColumnRenamed("node", "__linked"), F.col("__node") == F.col("__linked"), "left").filter("__node is not null")
    named = written(classes.select(F.col("d1").alias("__d1"), F.col("d2").alias("__d2"), F.col("n_shingles").alias("__n"), F.coalesce("component", "__node").alias("__comp"), "__rows"), "classes")
    # A class of more than a thousandth of all rows does not meet in one task; there are less than a thousand of them.
    large = F.col("__rows") * LARGE > (named.agg(F.sum("__rows")).first()[0] or 0)
    hot, rest = F.broadcast(named.filter(large)), named.filter(~large)
    own = (F.col("d1") == F.col("__d1")) & (F.col("d2") == F.col("__d2")) & (F.col("n_shingles") == F.col("__n"))
    rows = sketch.drop("bands")
    plain = F.col("doc_id").isNull() | (F.col("n_shingles") == 0)
    some = rows.filter(~plain)
    out = some.join(hot, own).unionByName(some.join(hot, own, "left_anti").join(rest, own, "left")).unionByName(rows.filter(plain), allowMissingColumns=True)
    comp = F.when(F.col("doc_id").isNotNull(), F.coalesce("__comp", "doc_id"))
    return out.select("doc_id", "n_shingles", comp.alias("component_id"), F.col("doc_id").eqNullSafe(comp).alias("kept"))


def digest(docs: DataFrame) -> DataFrame:
    return groups(docs, k=3, num=85, den=100)


def distinct_docs(docs: DataFrame, k: int = 5, num: int = 80, den: int = 100) -> DataFrame:
    """docs without all but one document of each group; all columns stay.

    Rows of one doc_id with different texts are judged each by its own text;
    rows that agree in doc_id and text leave one row, those without doc_id stay.
    """
    named = docs.filter("doc_id is not null")
    if named.groupBy("doc_id").agg(F.count(F.lit(1)).alias("__n")).filter("__n > 1").isEmpty():
        gone = groups(docs, k, num, den).filter(~F.col("kept")).select(F.col("doc_id").alias("__gone"))
        return docs.join(gone, F.col("doc_id") == F.col("__gone"), "left_anti")
    # Numbers in the order of doc_id stand for the rows, so that the least doc_id of a group stays here too.
    rows = named.dropDuplicates(["doc_id", "text"]).unionByName(docs.filter("doc_id is null"))
    rows = written(rows.orderBy("doc_id", "text").withColumn("__row", F.monotonically_increasing_id()), "numbered")
    own = F.when(F.col("doc_id").isNotNull(), F.col("__row")).alias("doc_id")
    gone = groups(rows.select(own, "text"), k, num, den).filter(~F.col("kept")).select(F.col("doc_id").alias("__gone"))
    return rows.join(gone, F.col("__row") == F.col("__gone"), "left_anti").select(*docs.columns)
