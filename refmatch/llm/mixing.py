"""Mixing sources to target weights by systematic sampling of whole documents.

Every document of a source is expected target/size-of-source times. Documents
of a source stand in order of size (so that long and short ones are drawn
evenly), expected copies are summed along that order, one offset per source is
added, and a document is emitted once for each whole number that its stretch
crosses. The running sum is rank * rate; ranks come from counts per (source,
size, slice of a hash of the id), so no task ever holds a whole source.

Sources without words have target 0; texts that are null or without words have
size 0 and draw nothing of value. Null sources form a source of their own, last
in order. Repeated rows are rows of their own; null ids sort first among equals.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .shared import written

# Weights that repeat over the sources, share of all sizes, most copies of a word.
WEIGHTS = (3, 1, 2)
SHARE_NUM, SHARE_DEN = 3, 2
MOST = 2
#: Hex digits of the hash that cut equal sizes of a source into slices.
SLICE_DIGITS = 3


def word_count(text: str = "text") -> Column:
    return F.coalesce(F.regexp_count(F.col(text), F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")


def source_targets(sizes: DataFrame) -> DataFrame:
    """__source, source_size, target, rate and offset of each source. sizes: __source, __size.

    A level is found at which min(cap, weight * level) spends the share of all
    sizes: sources whose cap lies below it stop there, the others divide the rest.
    """
    per = sizes.groupBy("__source").agg(F.sum("__size").alias("source_size"))
    order = Window.orderBy(F.col("__source").asc_nulls_last())
    per = per.withColumn("__no", F.row_number().over(order))
    per = per.withColumn("__w", F.element_at(F.array(*(F.lit(w) for w in WEIGHTS)), F.pmod(F.col("__no") - 1, F.lit(len(WEIGHTS))) + 1).cast("long"))
    per = per.withColumn("__cap", F.col("source_size") * MOST)
    by_ratio = Window.orderBy((F.col("__cap") / F.col("__w")), "__no")
    before = by_ratio.rowsBetween(Window.unboundedPreceding, -1)
    whole = Window.partitionBy(F.lit(1))
    zero = F.lit(0).cast("long")
    per = per.withColumns({"__spent": F.coalesce(F.sum("__cap").over(before), zero), "__wbefore": F.coalesce(F.sum("__w").over(before), zero), "__all": F.sum("source_size").over(whole), "__wall": F.sum("__w").over(whole)})
    level = (F.col("__all") * SHARE_NUM - F.col("__spent") * SHARE_DEN) / (SHARE_DEN * (F.col("__wall") - F.col("__wbefore")))
    per = per.withColumn("__level", level).withColumn("__full", F.col("__level") >= F.col("__cap") / F.col("__w"))
    # The level that holds is that of the first source that is not full; levels only rise before it.
    per = per.withColumn("__final", F.min(F.when(~F.col("__full"), F.struct((F.col("__cap") / F.col("__w")).alias("r"), F.col("__no").alias("n"), F.col("__level").alias("level")))).over(whole)["level"])
    target = F.when(F.col("__full") | F.col("__final").isNull(), F.col("__cap").cast("double")).otherwise(F.col("__w") * F.col("__final"))
    rate = F.when(F.col("source_size") > 0, target / F.col("source_size")).otherwise(F.lit(0.0))
    offset = F.conv(F.substring(F.md5(F.concat_ws(":", F.lit("mix"), F.col("__no").cast("string")).cast("binary")), 1, 7), 16, 10).cast("double") / F.lit(float(16**7))
    return per.select("__source", "source_size", target.alias("target"), rate.alias("__rate"), offset.alias("__offset"))


def copies(docs: DataFrame, keep: list[str], doc_id: str = "doc_id", text: str = "text", source: str = "source") -> DataFrame:
    """Columns keep with size, source_size, target and copies (long) of every document."""
    df = docs.select(*(F.col(c) for c in keep), F.col(source).alias("__source"), word_count(text).alias("__size"), F.col(doc_id).alias("__id"))
    df = df.withColumn("__hash", F.md5(F.coalesce(F.col("__id").cast("string"), F.lit("")).cast("binary"))).withColumn("__slice", F.substring("__hash", 1, SLICE_DIGITS))
    # Written, since three steps read them: the texts are counted once for the cells and once for the rows.
    cells = written(df.groupBy("__source", "__size", "__slice").agg(F.count(F.lit(1)).alias("__n")), "cells")
    # Ranks before each cell: over sizes of a source, then over slices of a size.
    by_size = cells.groupBy("__source", "__size").agg(F.sum("__n").alias("__m"))
    size_before = F.coalesce(F.sum("__m").over(Window.partitionBy("__source").orderBy("__size").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    by_size = by_size.select(F.col("__source").alias("__s2"), F.col("__size").alias("__z2"), size_before.alias("__before_size"))
    slice_before = F.coalesce(F.sum("__n").over(Window.partitionBy("__source", "__size").orderBy("__slice").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    cells = cells.withColumn("__before_slice", slice_before).join(by_size, F.col("__source").eqNullSafe(F.col("__s2")) & (F.col("__size") == F.col("__z2")))
    targets = source_targets(cells.select("__source", (F.col("__size") * F.col("__n")).alias("__size")))
    cells = cells.select(F.col("__source").alias("__s3"), F.col("__size").alias("__z3"), F.col("__slice").alias("__l3"), (F.col("__before_size") + F.col("__before_slice")).alias("__before"))
    cells = cells.join(targets, F.col("__s3").eqNullSafe(F.col("__source"))).drop("__source")
    within = Window.partitionBy("__source", "__size", "__slice").orderBy("__hash", F.col("__id").asc_nulls_first())
    df = df.withColumn("__in", F.row_number().over(within))
    df = df.join(cells, F.col("__source").eqNullSafe(F.col("__s3")) & (F.col("__size") == F.col("__z3")) & (F.col("__slice") == F.col("__l3")))
    rank = (F.col("__before") + F.col("__in")).cast("double")
    crossed = F.floor(rank * F.col("__rate") + F.col("__offset")) - F.floor((rank - 1) * F.col("__rate") + F.col("__offset"))
    return df.select(*(F.col(c) for c in keep), F.col("__size").alias("size"), "source_size", "target", F.greatest(crossed, F.lit(0)).cast("long").alias("copies"))


def digest(docs: DataFrame) -> DataFrame:
    out = copies(docs.select("doc_id", "text", "source"), ["doc_id"])
    return out.select("doc_id", "size", "source_size", "target", (F.col("copies") * F.col("size")).alias("taken"))


def mix(docs: DataFrame) -> DataFrame:
    """The mix itself: each document as often as it is drawn, all columns of docs, and the number of the copy from 1 in copy_no."""
    names = docs.columns
    plain = docs.select(*(F.col(c).alias(f"__c{i}") for i, c in enumerate(names)))
    where = {c: f"__c{i}" for i, c in enumerate(names)}
    out = copies(plain, [f"__c{i}" for i in range(len(names))], where["doc_id"], where["text"], where["source"])
    out = out.filter(F.col("copies") > 0).select("*", F.explode(F.sequence(F.lit(1), F.col("copies").cast("int"))).alias("__copy"))
    return out.select(*(F.col(f"__c{i}").alias(c) for i, c in enumerate(names)), F.col("__copy").cast("long").alias("copy_no"))
