"""The methods in SQL: views of a store, table functions and scalar functions."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql.functions import arrow_udf, udtf

from refmatch.functions.kernel import pair_costs
from refmatch.operators.lookup import Store
from refmatch.shipping import ship
from refmatch.spec import MatchSpec

_TUPLE = "array<struct<col:int,pos:int,token:string,w:double>>"


@udtf(returnType="gram string, pos int")
class QGrams:
    """qgrams(token, q): grams of a token with their places."""

    def eval(self, token: str, q: int) -> Iterator[tuple]:
        if token is not None:
            for i in range(max(len(token) - q, 0) + 1):
                yield token[i : i + q], i + 1


def register(spark: SparkSession, store: Store) -> None:
    """Views ref, vocab and gram_index; qgrams(token, q); transform_cost(u, v) on weighted tuples."""
    ship(spark)
    store.ref.createOrReplaceTempView("ref")
    store.weights.vocab.createOrReplaceTempView("vocab")
    if store.index is not None:
        store.index.rows.createOrReplaceTempView("gram_index")
    spark.udtf.register("qgrams", QGrams)
    spark.udf.register("transform_cost", cost_function(store.spec))


def cost_function(spec: MatchSpec):  # noqa: ANN201
    @arrow_udf("double")
    def transform_cost(u: pa.Array, v: pa.Array) -> pa.Array:
        return pa.array(pair_costs(u, v, spec))

    return transform_cost
