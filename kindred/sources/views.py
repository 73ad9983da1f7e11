"""The given tables and the record views derived from them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.tokens import field_keywords, keywords

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def records(rows: DataFrame, key: str, text: str) -> DataFrame:
    """(rec_id, keywords); rows without keywords have nothing to hash and are left out."""
    # A letter or digit in the text is one in its keywords too; only a text without any is taken apart to tell.
    some = F.col(text).rlike("[\\p{L}\\p{N}]") | (F.size(keywords(F.col(text))) > 0)
    return rows.where(F.col(text).isNotNull() & some).select(F.col(key).cast("bigint").alias("rec_id"), keywords(F.col(text)).alias("keywords"))


def full_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return records(table(spark, sf_dir, "documents"), "doc_id", "text")


def customers(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "customer").join(table(spark, sf_dir, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(table(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return rows.select(F.col("c_custkey").cast("bigint").alias("rec_id"), field_keywords([F.col(c) for c in ("c_name", "c_mktsegment", "n_name", "r_name")]).alias("keywords"))


def suppliers(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "supplier").join(table(spark, sf_dir, "nation"), F.col("s_nationkey") == F.col("n_nationkey")).join(table(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return rows.select(F.col("s_suppkey").cast("bigint").alias("rec_id"), field_keywords([F.col(c) for c in ("s_name", "n_name", "r_name")]).alias("keywords"))


def orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    fields = [F.col("o_orderstatus"), F.col("o_orderpriority"), F.date_format("o_orderdate", "yyyy-MM-dd"), F.concat(F.lit("customer"), F.col("o_custkey"))]
    return table(spark, sf_dir, "orders").select(F.col("o_orderkey").cast("bigint").alias("rec_id"), field_keywords(fields).alias("keywords"))


def parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "part").select(F.col("p_partkey").cast("bigint").alias("rec_id"), field_keywords([F.col(c) for c in ("p_name", "p_brand", "p_type")] + [F.col("p_size").cast("string")]).alias("keywords"))


def conversations(spark: SparkSession, sf_dir: str) -> DataFrame:
    turns = table(spark, sf_dir, "conversations").groupBy("conv_id").agg(F.array_sort(F.collect_list(F.struct("turn", "text"))).alias("turns"))
    return records(turns.select("conv_id", F.array_join(F.col("turns.text"), " ").alias("text")), "conv_id", "text")


def every_50th(rows: DataFrame, key: str = "rec_id") -> DataFrame:
    """The fixed query set: rows whose id is divisible by 50, so its share does not shrink as the table grows."""
    return rows.where(F.col(key) % 50 == 0).withColumnsRenamed({key: "q_id"})
