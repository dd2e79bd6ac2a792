"""Reference relations (tid, a1..an) over the given tables, and readers and writers of other formats."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from refmatch.spec import MatchSpec

DOC_SPEC = MatchSpec()
CUST_SPEC = MatchSpec(stop_gram=500)
SUPP_SPEC = MatchSpec(columns=("a1", "a2", "a3"))
PASS_SPEC = MatchSpec(columns=("a1",), stop_gram=None)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _distinct(rows: DataFrame, names: list[str]) -> DataFrame:
    """One row for each distinct tuple, with its least id."""
    return rows.groupBy(*names).agg(F.min("tid").alias("tid")).select("tid", *names)


def docref(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Heads of the English documents: five name-like tokens, two city-like ones, the source, a five-digit code."""
    docs = table(spark, sf_dir, "documents").filter("lang = 'en'")
    t = F.filter(F.split(F.lower("text"), "[^a-z0-9]+"), lambda x: x != "")
    rows = docs.select("doc_id", "source", "n_chars", t.alias("t")).select(
        F.col("doc_id").alias("tid"),
        F.concat_ws(" ", F.slice("t", 1, 5)).alias("a1"),
        F.when(F.size("t") > 5, F.concat_ws(" ", F.slice("t", 6, 2))).alias("a2"),
        F.col("source").alias("a3"),
        F.lpad(F.col("n_chars").cast("string"), 5, "0").alias("a4"),
    )
    return _distinct(rows, ["a1", "a2", "a3", "a4"])


def custref(spark: SparkSession, sf_dir: str) -> DataFrame:
    c, n, r = (table(spark, sf_dir, t) for t in ("customer", "nation", "region"))
    rows = c.join(n, F.col("c_nationkey") == F.col("n_nationkey")).join(r, F.col("n_regionkey") == F.col("r_regionkey"))
    return rows.select(F.col("c_custkey").alias("tid"), F.col("c_name").alias("a1"), F.col("n_name").alias("a2"), F.col("r_name").alias("a3"), F.col("c_mktsegment").alias("a4"))


def partref(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "part").select(F.col("p_partkey").alias("tid"), F.col("p_name").alias("a1"), F.col("p_brand").alias("a2"), F.col("p_type").alias("a3"), F.col("p_size").cast("string").alias("a4"))


def suppref(spark: SparkSession, sf_dir: str) -> DataFrame:
    s, n, r = (table(spark, sf_dir, t) for t in ("supplier", "nation", "region"))
    rows = s.join(n, F.col("s_nationkey") == F.col("n_nationkey")).join(r, F.col("n_regionkey") == F.col("r_regionkey"))
    return rows.select(F.col("s_suppkey").alias("tid"), F.col("s_name").alias("a1"), F.col("n_name").alias("a2"), F.col("r_name").alias("a3"))


def orgref(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Company-like tuples: a rare head word beside frequent long ones, and a code of little information."""
    docs = table(spark, sf_dir, "documents").filter("lang = 'en'")
    t = F.filter(F.split(F.lower("text"), "[^a-z0-9]+"), lambda x: x != "")
    heads = docs.select("doc_id", F.get(t, F.lit(2)).alias("head")).filter("head is not null")
    n = heads.count()
    numbered = heads.selectExpr("head", "row_number() over (order by doc_id) - 1 as no")
    c, na, r = (table(spark, sf_dir, x) for x in ("customer", "nation", "region"))
    rows = c.join(na, F.col("c_nationkey") == F.col("n_nationkey")).join(r, F.col("n_regionkey") == F.col("r_regionkey")).join(numbered, F.col("c_custkey") % max(n, 1) == F.col("no"))
    suffix = F.element_at(F.array(*(F.lit(x) for x in ("corporation", "company", "incorporated", "limited"))), (F.col("c_custkey") % 4 + 1).cast("int"))
    rows = rows.select(
        F.col("c_custkey").alias("tid"),
        F.concat_ws(" ", "head", F.lower("c_mktsegment"), suffix).alias("a1"),
        F.translate(F.lower("n_name"), "_", " ").alias("a2"),
        F.lower("r_name").alias("a3"),
        F.lpad((F.col("c_nationkey") * 37 + F.col("c_custkey") % 7).cast("string"), 5, "0").alias("a4"),
    )
    return _distinct(rows, ["a1", "a2", "a3", "a4"])


def pageref(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = table(spark, sf_dir, "pages")
    return p.select(F.col("page_id").alias("tid"), F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("a1"), F.regexp_extract("url", "^[a-z]+://([^/]+)", 1).alias("a2"), F.regexp_extract("url", "^[a-z]+://[^/]+([^?#]*)", 1).alias("a3"))


def word_windows(text: Column, size: int = 8) -> Column:
    """Every run of size words of the whole text, lower-case, letters and digits of any script; a shorter text is one run."""
    t = F.filter(F.split(F.lower(F.coalesce(text, F.lit(""))), r"[^\p{L}\p{M}\p{N}]+"), lambda x: x != "")
    # The words as a lambda's variable: as an expression they would be split anew for each run.
    runs = F.transform(F.array(t), lambda w: F.transform(F.sequence(F.lit(1), F.greatest(F.size(w) - size + 1, F.lit(1))), lambda i: F.concat_ws(" ", F.slice(w, i, size))))
    return F.array_distinct(F.filter(F.flatten(runs), lambda x: x != ""))


def windows(texts: DataFrame, name: str) -> DataFrame:
    """(name, a1): the distinct word windows of the texts, each named by its fingerprint."""
    return texts.select(F.explode(word_windows(F.col("text"))).alias("a1")).distinct().select(F.xxhash64("a1").alias(name), "a1")


def passref(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Windows of all benchmark items."""
    return windows(table(spark, sf_dir, "benchmark"), "tid")


#: Rows of the toy relation and inputs, as data.
ORGS = [(1, "Boeing Company", "Seattle", "WA", "98004"), (2, "Bon Corporation", "Seattle", "WA", "98014"), (3, "Companions", "Seattle", "WA", "98024")]
ORG_INPUTS = [(1, "Beoing Company", "Seattle", "WA", "98004"), (2, "Beoing Co.", "Seattle", "WA", "98004"), (3, "Beoing Corporation", "Seattle", "WA", "98004"), (4, "Company Beoing", "Seattle", None, "98014")]


def orgs(spark: SparkSession) -> tuple[DataFrame, DataFrame]:
    """The toy reference relation and its inputs."""
    names = "a1 string, a2 string, a3 string, a4 string"
    return spark.createDataFrame(ORGS, f"tid long, {names}"), spark.createDataFrame(ORG_INPUTS, f"input_id long, {names}")


FORMATS = ("parquet", "orc", "json", "csv")


def round_trip(df: DataFrame, kind: str, path: str) -> DataFrame:
    """Writes df in one of FORMATS and reads it back under its own schema."""
    writer = df.write.mode("overwrite")
    (writer.option("header", True) if kind == "csv" else writer).format(kind).save(path)
    reader = df.sparkSession.read.schema(df.schema)
    return (reader.option("header", True) if kind == "csv" else reader).format(kind).load(path)
