"""Gram by gram replay of the early-stopping lookup for each input, with exact counters: a cross-check of the set-at-a-time loop."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from refmatch.shipping import ship

from .gram_index import KEY
from .lookup import Store, hits, probes, verified


def replay_lookup(inputs: DataFrame, store: Store) -> DataFrame:
    """input_id, tid, similarity, lookups, tids_processed, tids_admitted, fetched, stopped_early (k = 1, printed bound).

    All touched tuples of an input are compared beforehand; one input's probes,
    lists and similarities form a group, bounded by the stop threshold times its probes.
    """
    ship(inputs.sparkSession)
    u = store.inputs(inputs)
    p = probes(u, store.spec)
    lists = p.join(store.index.rows.select(*KEY, "tids"), KEY, "left").select("input_id", "rnk", "w", "w_u", "tids")
    sims = verified(hits(p, store.index).select("input_id", "tid").distinct(), u, store)

    def run(key: tuple, steps: pd.DataFrame, known: pd.DataFrame) -> pd.DataFrame:
        steps = steps.sort_values("rnk")
        exact = dict(zip(known.tid, known.similarity, strict=True))
        total, w_u, score, seen = float(steps.w.sum()), float(steps.w_u.iloc[0]), {}, 0.0
        lookups = processed = fetched = 0
        best, early = None, False
        for row in steps.itertuples():
            lookups += 1
            seen += row.w
            for t in row.tids if row.tids is not None else ():
                score[t] = score.get(t, 0.0) + row.w
                processed += 1
            order = sorted(score.items(), key=lambda x: (-round(x[1], 9), x[0]))[:2]
            if not order or lookups == len(steps):
                continue
            following = order[1][1] if len(order) > 1 else 0.0
            outside = following + total - seen
            if order[0][1] / seen * total > outside + 1e-12:
                fetched += 1
                if exact[order[0][0]] >= outside / w_u - 1e-9:
                    best, early = order[0][0], True
                    break
        if not early and score:
            fetched += len(score)
            best = min(score, key=lambda t: (-round(exact[t], 9), t))
        return pd.DataFrame([{"input_id": key[0], "tid": best, "similarity": None if best is None else round(exact[best], 9), "lookups": lookups, "tids_processed": processed, "tids_admitted": len(score), "fetched": fetched, "stopped_early": early}])

    schema = "input_id long, tid long, similarity double, lookups long, tids_processed long, tids_admitted long, fetched long, stopped_early boolean"
    sims = sims.select(F.col("input_id").alias("in_id"), "tid", "similarity")
    return lists.groupBy("input_id").cogroup(sims.groupBy("in_id")).applyInPandas(run, schema)


def routes_of(matches: DataFrame, threshold: float) -> DataFrame:
    return matches.withColumn("route", F.when(F.col("similarity") >= threshold, "corrected").otherwise("review"))
