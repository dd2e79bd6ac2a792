"""Accuracy and cost measures."""

from __future__ import annotations

import math
import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from refmatch.spec import MatchSpec

from .lookup import Store, candidate_scores, early_stop_lookup, probes, scan_lookup


def seed_accuracy(matches: DataFrame, inputs: DataFrame) -> DataFrame:
    """n, hits, accuracy: share of the inputs whose first match is the tuple that they were made from."""
    first = matches.filter("rnk = 1").select(F.col("input_id").alias("__in"), "tid")
    hit = F.coalesce(F.col("tid") == F.col("seed_tid"), F.lit(False)).cast("long")
    return inputs.select("input_id", "seed_tid").join(first, F.col("input_id") == F.col("__in"), "left").agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.sum(hit), F.lit(0)).alias("hits"), F.round(F.avg(hit), 6).alias("accuracy"))


def recall(matches: DataFrame, best: DataFrame) -> DataFrame:
    """n, same_set and same_value: share of the baseline's rows that are found, by tuple and by similarity."""
    a = best.select("input_id", "rnk", F.col("tid").alias("t0"), F.col("similarity").alias("s0"))
    b = matches.select(F.col("input_id").alias("i1"), F.col("rnk").alias("r1"), F.col("tid").alias("t1"), F.col("similarity").alias("s1"))
    both = a.join(b, (F.col("input_id") == F.col("i1")) & (F.col("rnk") == F.col("r1")), "left")
    return both.agg(F.count(F.lit(1)).alias("n"), F.round(F.avg(F.coalesce(F.col("t0") == F.col("t1"), F.lit(False)).cast("int")), 6).alias("same_set"), F.round(F.avg(F.coalesce(F.abs(F.col("s0") - F.col("s1")) < 1e-6, F.lit(False)).cast("int")), 6).alias("same_value"))


def candidate_sizes(inputs: DataFrame, store: Store, spec: MatchSpec) -> DataFrame:
    """n inputs, candidates verified and tuples processed for each of them without early stop, look-ups."""
    p = probes(store.inputs(inputs), spec)
    touched = candidate_scores(p, store.index, spec).groupBy("input_id").agg(F.count(F.lit(1)).alias("c"))
    lists = p.join(store.index.rows.filter("tids is not null").select("gram", "coord", "col", "freq"), ["gram", "coord", "col"], "left").groupBy("input_id").agg(F.coalesce(F.sum("freq"), F.lit(0)).alias("t"), F.count(F.lit(1)).alias("l"))
    rows = inputs.select("input_id").join(touched, "input_id", "left").join(lists, "input_id", "left").na.fill(0)
    return rows.agg(F.count(F.lit(1)).alias("n"), F.round(F.avg("c"), 6).alias("candidates"), F.round(F.avg("t"), 6).alias("tids_processed"), F.round(F.avg("l"), 6).alias("lookups"))


def early_stop_measures(inputs: DataFrame, store: Store, kind: str = "geometric", early: bool = True) -> DataFrame:
    """Share answered early; tuples fetched by whether that was so; tuples processed and look-ups, all a mean input."""
    c = early_stop_lookup(inputs, store, kind, counters=True, early=early)
    mean = lambda cond, x: F.round(F.avg(F.when(cond, F.col(x))), 6)
    stopped = F.col("stopped_early")
    return c.agg(F.count(F.lit(1)).alias("n"), F.round(F.avg(stopped.cast("int")), 6).alias("early_fraction"), mean(stopped, "fetched").alias("fetched_early"), mean(~stopped, "fetched").alias("fetched_late"), F.round(F.avg("tids_processed"), 6).alias("tids_processed"), F.round(F.avg("lookups"), 6).alias("lookups"))


def seconds(df: DataFrame) -> float:
    """Wall time of computing all rows."""
    t = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - t


def normalized_elapsed(inputs: DataFrame, store: Store, run=early_stop_lookup) -> dict[str, float]:  # noqa: ANN001
    """Time of a batch and of building the store by the time of one input's scan, and break_even: the number of inputs from which building and looking up takes less than scanning."""
    one, n = inputs.limit(1), inputs.count()
    seconds(scan_lookup(one, store))
    unit = seconds(scan_lookup(one, store))
    t = time.perf_counter()
    seconds(run(inputs, store))
    batch = time.perf_counter() - t
    t = time.perf_counter()
    Store.build(store.ref, store.spec).saved()
    build = time.perf_counter() - t
    saved = unit - batch / max(n, 1)
    return {"scan_one": unit, "batch": batch, "normalized": batch / unit, "build": build, "build_normalized": build / unit, "break_even": math.ceil(build / saved) if saved > 0 else math.inf}


def io_model(index_rows: DataFrame, tokens: DataFrame, spec: MatchSpec) -> DataFrame:
    """Published cost of a build: raw postings m*q*H*N and entries*(12+q), from the actual numbers."""
    e = index_rows.agg(F.count(F.lit(1)).alias("entries"), F.sum("freq").alias("n_postings"))
    m = tokens.agg((F.count(F.lit(1)) / F.countDistinct("id")).alias("mean_tokens"), F.countDistinct("id").alias("n"))
    h = max(spec.h, 1)
    return e.join(m).select("entries", "n_postings", F.round("mean_tokens", 6).alias("mean_tokens"), F.round(F.col("mean_tokens") * spec.q * h * F.col("n") + F.col("entries") * (12 + spec.q), 6).alias("io_cost"))
