"""The gram index: (gram, coordinate, column) -> number and list of tuples."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from refmatch.functions.text import signature_rows, token_table
from refmatch.spec import MatchSpec
from refmatch.storage import written

KEY = ["gram", "coord", "col"]


def signatures(tokens: DataFrame, spec: MatchSpec) -> DataFrame:
    """(col, token, coord, gram, share) of distinct tokens: each is signed once, however often it occurs."""
    return tokens.select("col", "token").distinct().select("col", "token", F.inline(signature_rows(F.col("token"), spec)))


def postings(ref: DataFrame, spec: MatchSpec) -> DataFrame:
    """(gram, coord, col, tid), without repeats."""
    tokens = token_table(ref, spec)
    sig = signatures(tokens, spec).select(F.col("col").alias("__col"), F.col("token").alias("__token"), "coord", "gram")
    rows = tokens.join(sig, (F.col("col") == F.col("__col")) & (F.col("token") == F.col("__token")))
    return rows.select("gram", "coord", "col", F.col("id").alias("tid")).distinct()


def lists(rows: DataFrame, stop: int | None) -> DataFrame:
    """Index rows of postings. Keys are counted first; lists are gathered only for those up to stop, so no row grows beyond it."""
    if stop is None:
        return rows.groupBy(*KEY).agg(F.count(F.lit(1)).alias("freq"), F.array_sort(F.collect_list("tid")).alias("tids"))
    freq = rows.groupBy(*KEY).agg(F.count(F.lit(1)).alias("freq"))
    stops = freq.filter(F.col("freq") > stop)
    short = rows.join(stops.select(*KEY), KEY, "left_anti").groupBy(*KEY).agg(F.count(F.lit(1)).alias("freq"), F.array_sort(F.collect_list("tid")).alias("tids"))
    return short.unionByName(stops.withColumn("tids", F.lit(None).cast("array<bigint>")))


class GramIndex:
    """rows: gram, coord, col, freq, tids (null above the stop threshold).

    stops are the postings of the keys above the threshold, which no lookup
    reads: they are kept for append and delete, None if there is no threshold.
    """

    def __init__(self, rows: DataFrame, spec: MatchSpec, stops: DataFrame | None = None):
        self.rows, self.spec, self.stops = rows, spec, stops

    @classmethod
    def build(cls, ref: DataFrame, spec: MatchSpec) -> GramIndex:
        raw = postings(ref, spec)
        rows = lists(raw, spec.stop_gram)
        return cls(rows, spec, None if spec.stop_gram is None else raw.join(rows.filter("tids is null").select(*KEY), KEY, "left_semi"))

    def saved(self) -> GramIndex:
        """The same as tables in the shared folder; after many appends and deletes this also compacts the index."""
        return GramIndex(written(self.rows, "index"), self.spec, self.stops if self.stops is None else written(self.stops, "index-stops"))

    def save(self, name: str, buckets: int = 64) -> None:
        """Catalog tables, bucketed by gram and sorted by the whole key: joins on the key do not move them (see load)."""
        for df, table in ((self.rows, name), (self.stops, f"{name}_stops")):
            if df is not None:
                df.write.mode("overwrite").bucketBy(buckets, "gram").sortBy(*KEY).option("compression", "zstd").saveAsTable(table)

    @classmethod
    def load(cls, spark: SparkSession, name: str, spec: MatchSpec) -> GramIndex:
        """Joins on (gram, coord, col) use the bucketing by gram once keys need not all be clustered."""
        spark.conf.set("spark.sql.requireAllClusterKeysForCoPartition", "false")
        return cls(spark.table(name), spec, spark.table(f"{name}_stops") if spark.catalog.tableExists(f"{name}_stops") else None)

    def save_files(self, path: str, partitions: int = 64) -> None:
        """Plain files in key order, with Bloom filters on gram: readers skip row groups by range and by filter."""
        out = self.rows.repartitionByRange(partitions, *KEY).sortWithinPartitions(*KEY)
        out.write.mode("overwrite").option("parquet.bloom.filter.enabled#gram", "true").parquet(path)

    def token_frequencies(self) -> DataFrame:
        """Frequencies of tokens as the index has them: its rows of coordinate 0."""
        return self.rows.filter("coord = 0").select("col", F.col("gram").alias("token"), "freq")

    def append(self, ref: DataFrame) -> GramIndex:
        """The index with more tuples, whose tids it does not have yet. Only their postings are made, and only keys that they touch change."""
        new = written(postings(ref, self.spec), "postings")
        touched, kept = self._split(new)
        over = self._over(touched)
        # Keys above the threshold stay there: only their counts grow.
        counts = touched.filter("tids is null").select(*KEY, "freq").unionByName(new.join(over, KEY, "left_semi").groupBy(*KEY).agg(F.count(F.lit(1)).alias("freq")))
        counts = counts.groupBy(*KEY).agg(F.sum("freq").alias("freq")).withColumn("tids", F.lit(None).cast("array<bigint>"))
        listed = touched.filter("tids is not null").select(*KEY, F.explode("tids").alias("tid")).unionByName(new.join(over, KEY, "left_anti")).distinct()
        made = written(lists(listed, self.spec.stop_gram), "lists")
        stops = self.stops
        if stops is not None:
            crossed = listed.join(made.filter("tids is null").select(*KEY), KEY, "left_semi")
            stops = stops.unionByName(new.join(over, KEY, "left_semi")).unionByName(crossed)
        return GramIndex(kept.unionByName(counts).unionByName(made), self.spec, stops)

    def delete(self, ref: DataFrame) -> GramIndex:
        """The index without some of its tuples (with their columns, from which the touched keys follow)."""
        gone = written(postings(ref, self.spec), "postings")
        touched, kept = self._split(gone)
        less = touched.filter("tids is null").select(*KEY, "freq").unionByName(gone.join(self._over(touched), KEY, "left_semi").groupBy(*KEY).agg((-F.count(F.lit(1))).alias("freq")))
        less = written(less.groupBy(*KEY).agg(F.sum("freq").alias("freq")), "counts")
        listed = touched.filter("tids is not null").select(*KEY, F.explode("tids").alias("tid"))
        stops, still = self.stops, less
        if stops is not None:
            # Keys that fall to the threshold get their lists back.
            still, back = less.filter(F.col("freq") > self.spec.stop_gram), less.filter(F.col("freq") <= self.spec.stop_gram).select(*KEY)
            listed = listed.unionByName(stops.join(back, KEY, "left_semi"))
            stops = stops.join(back, KEY, "left_anti").join(gone, [*KEY, "tid"], "left_anti")
        made = lists(listed.join(gone, [*KEY, "tid"], "left_anti"), self.spec.stop_gram)
        return GramIndex(kept.unionByName(still.withColumn("tids", F.lit(None).cast("array<bigint>"))).unionByName(made), self.spec, stops)

    def _split(self, delta: DataFrame) -> tuple[DataFrame, DataFrame]:
        """Rows of the keys in delta, and all others."""
        if self.stops is None and self.spec.stop_gram is not None:
            raise ValueError("an index with stop grams changes only beside the postings of its stop grams")
        keys = delta.select(*KEY).distinct()
        return self.rows.join(keys, KEY, "left_semi"), self.rows.join(keys, KEY, "left_anti")

    @staticmethod
    def _over(touched: DataFrame) -> DataFrame:
        return touched.filter("tids is null").select(*KEY)

    def stats(self) -> DataFrame:
        """entries, postings, stop grams and the largest list by coordinate and column."""
        stop = F.col("tids").isNull()
        return self.rows.groupBy("coord", "col").agg(F.count(F.lit(1)).alias("entries"), F.sum("freq").alias("n_postings"), F.sum(stop.cast("long")).alias("stop_grams"), F.max("freq").alias("largest"))

    def describe(self) -> str:
        return json.dumps({"q": self.spec.q, "h": self.spec.h, "with_token": self.spec.with_token, "stop_gram": self.spec.stop_gram})
