"""Token frequencies and weights, and the compact forms of the frequency cache."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from refmatch.functions.text import token_table
from refmatch.spec import MatchSpec


def token_frequencies(tokens: DataFrame) -> DataFrame:
    """(col, token, freq): tuples whose column has the token; tokens are distinct within a column already."""
    return tokens.groupBy("col", "token").agg(F.count(F.lit(1)).alias("freq"))


def weighted(freqs: DataFrame, n: int | DataFrame, spec: MatchSpec) -> DataFrame:
    """vocab (col, token, freq, weight). n: number of tuples, or a one-row frame of it (n)."""
    if isinstance(n, DataFrame):
        freqs = freqs.join(F.broadcast(n.select(F.col("n").alias("__n"))))
        size = F.col("__n")
    else:
        size = F.lit(n)
    kinds = {"idf": F.ln(size / F.col("freq")), "unit": F.lit(1.0), "length": F.length("token").cast("double")}
    if spec.weights not in kinds:
        raise ValueError(f"unknown weights {spec.weights}")
    return with_column_weights(freqs.select("col", "token", "freq", kinds[spec.weights].alias("weight")), spec.column_weights)


def with_column_weights(vocab: DataFrame, column_weights: tuple[float, ...] | None) -> DataFrame:
    if column_weights is None:
        return vocab
    return vocab.withColumn("weight", F.col("weight") * F.element_at(F.array(*(F.lit(float(w)) for w in column_weights)), F.col("col")))


def column_defaults(vocab: DataFrame, unknown: str = "mean_distinct") -> DataFrame:
    """(col, n_distinct, mean_weight): the weight of an unseen token, over distinct tokens or over occurrences."""
    mean = F.avg("weight") if unknown == "mean_distinct" else F.sum(F.col("weight") * F.col("freq")) / F.sum("freq")
    return vocab.groupBy("col").agg(F.count(F.lit(1)).alias("n_distinct"), mean.alias("mean_weight"))


class TokenWeights:
    """Weights of a reference relation's tokens.

    mode: 'exact' keys by the token, 'digest' by 16 bytes of it, 'bounded' by
    one of a number of buckets in which frequencies add up (at most to n).
    """

    def __init__(self, vocab: DataFrame, spec: MatchSpec, mode: str = "exact", buckets: int = 0):
        self.vocab, self.spec, self.mode, self.buckets = vocab, spec, mode, buckets
        self.defaults = column_defaults(vocab, spec.unknown)

    @classmethod
    def build(cls, ref: DataFrame, spec: MatchSpec, mode: str = "exact", buckets: int = 0) -> TokenWeights:
        n = ref.agg(F.count(F.lit(1)).alias("n"))
        freqs = token_frequencies(token_table(ref, spec))
        if mode == "bounded":
            merged = freqs.groupBy("col", bucket_key(buckets).alias("token")).agg(F.sum("freq").alias("freq"))
            merged = merged.join(F.broadcast(n)).select("col", "token", F.least("freq", "n").alias("freq"))
            return cls(weighted(merged, n, spec), spec, mode, buckets)
        if mode == "digest":
            freqs = freqs.select("col", digest_key().alias("token"), "freq")
        return cls(weighted(freqs, n, spec), spec, mode)

    @classmethod
    def from_table(cls, vocab: DataFrame, spec: MatchSpec) -> TokenWeights:
        """Weights (col, token, freq, weight) from any source."""
        return cls(vocab, spec)

    def attach(self, tokens: DataFrame) -> DataFrame:
        """tokens with w: the token's weight, or its column's default where it is unseen. The planner picks the join by size."""
        key = {"exact": F.col("token"), "digest": digest_key(), "bounded": bucket_key(self.buckets)}[self.mode]
        v = self.vocab.select(F.col("col").alias("__col"), F.col("token").alias("__key"), "weight")
        d = self.defaults.select(F.col("col").alias("__dcol"), "mean_weight")
        out = tokens.withColumn("__own", key).join(v, (F.col("col") == F.col("__col")) & (F.col("__own") == F.col("__key")), "left")
        out = out.join(F.broadcast(d), F.col("col") == F.col("__dcol"), "left")  # one row a column
        return out.select(*tokens.columns, F.coalesce("weight", "mean_weight", F.lit(0.0)).alias("w"))


def digest_key() -> Column:
    return F.unhex(F.md5(F.concat_ws(":", F.col("col").cast("string"), "token").cast("binary")))


def bucket_key(buckets: int) -> Column:
    return F.pmod(F.conv(F.substring(F.md5(F.concat_ws(":", F.col("col").cast("string"), "token").cast("binary")), 1, 8), 16, 10).cast("long"), F.lit(buckets)).cast("string")


def prepared(df: DataFrame, weights: TokenWeights, id_col: str = "tid") -> DataFrame:
    """(id, tokens, w_u): each tuple's tokens with weights as one array, ordered by column and place, and their total weight.

    Tuples without tokens keep an empty array.
    """
    rows = weights.attach(token_table(df, weights.spec, id_col))
    packed = rows.groupBy("id").agg(F.sort_array(F.collect_list(F.struct("col", "pos", "token", "w"))).alias("tokens"))
    packed = packed.select(F.col("id").alias("__id"), "tokens")
    empty = F.expr("cast(array() as array<struct<col:int,pos:int,token:string,w:double>>)")
    out = df.select(F.col(id_col).alias("id")).join(packed, F.col("id") == F.col("__id"), "left").select("id", F.coalesce("tokens", empty).alias("tokens"))
    return out.withColumn("w_u", F.aggregate("tokens", F.lit(0.0), lambda s, t: s + t["w"]))


def cache_footprint(vocab: DataFrame, buckets: int) -> DataFrame:
    """Entries and bytes of the cache in its three forms: 50 bytes a token, 24 with a digest, 8 a bucket."""
    n = vocab.agg(F.count(F.lit(1)).alias("n"))
    rows = F.array(*(F.struct(F.lit(m).alias("mode"), e.cast("long").alias("entries"), (e * b).cast("long").alias("bytes")) for m, e, b in (("exact", F.col("n"), 50), ("digest", F.col("n"), 24), ("bounded", F.least(F.col("n"), F.lit(buckets)), 8))))
    return n.select(F.inline(rows))
