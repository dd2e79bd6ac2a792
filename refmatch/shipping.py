"""Getting this package to Python workers of any cluster: once per context, as a zip file through Spark's own file server."""

from __future__ import annotations

import os
import tempfile
import weakref
import zipfile
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

_sent: weakref.WeakSet = weakref.WeakSet()


def ship(spark: SparkSession) -> None:
    """Makes the package importable in the workers of the session's context."""
    sc = spark.sparkContext
    if sc in _sent:
        return
    top = os.path.dirname(os.path.abspath(__file__))
    out = os.path.join(tempfile.mkdtemp(prefix="refmatch-"), "refmatch.zip")
    with zipfile.ZipFile(out, "w", zipfile.ZIP_DEFLATED) as z:
        for folder, _, names in sorted(os.walk(top)):
            for name in sorted(names):
                if name.endswith(".py"):
                    path = os.path.join(folder, name)
                    z.write(path, os.path.join("refmatch", os.path.relpath(path, top)))
    sc.addPyFile(out)
    _sent.add(sc)


def map_arrow(df: DataFrame, run: Callable, schema: object) -> DataFrame:
    """mapInArrow with the package at hand in the workers."""
    ship(df.sparkSession)
    return df.mapInArrow(run, schema)
