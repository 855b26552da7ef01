"""Uncertain tables from the given ones."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import UncertainDB


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _lines(spark, sf_dir, item: str):
    part = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), F.col(item).alias("item"))
    return table(spark, sf_dir, "lineitem").join(part, "l_partkey")


def basket_type(spark: SparkSession, sf_dir: str) -> UncertainDB:
    """u1: orders by part type."""
    return UncertainDB(_lines(spark, sf_dir, "p_type").groupBy(F.col("l_orderkey").alias("tid"), "item").agg((F.max("l_quantity") / 50).alias("p")))


def basket_brand(spark: SparkSession, sf_dir: str) -> UncertainDB:
    """u2: orders by brand."""
    return UncertainDB(_lines(spark, sf_dir, "p_brand").groupBy(F.col("l_orderkey").alias("tid"), "item").agg((F.max("l_quantity") / 50).alias("p")))


def cust_brand(spark: SparkSession, sf_dir: str) -> UncertainDB:
    """u3: customers by brand."""
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), F.col("o_custkey").alias("tid"))
    return UncertainDB(_lines(spark, sf_dir, "p_brand").join(orders, "l_orderkey").groupBy("tid", "item").agg((F.max("l_quantity") / 50).alias("p")))


def supp_type(spark: SparkSession, sf_dir: str) -> UncertainDB:
    """u4: suppliers by part type."""
    return UncertainDB(_lines(spark, sf_dir, "p_type").groupBy(F.col("l_suppkey").alias("tid"), "item").agg((1 - 5 * F.avg("l_discount")).alias("p")))


def user_event(spark: SparkSession, sf_dir: str) -> UncertainDB:
    """u5: users by event type."""
    return UncertainDB(table(spark, sf_dir, "events").groupBy(F.col("user_id").alias("tid"), F.col("event_type").alias("item")).agg((F.avg("value") / (F.avg("value") + 20)).alias("p")))


def userday_event(spark: SparkSession, sf_dir: str) -> UncertainDB:
    """u6: users' days by event type."""
    day = F.date_diff(F.to_date("ts"), F.lit("1970-01-01").cast("date")).cast("long")
    return UncertainDB(table(spark, sf_dir, "events").groupBy((F.col("user_id") * 100_000 + day).alias("tid"), F.col("event_type").alias("item")).agg((F.max("value") / (F.max("value") + 50)).alias("p")))


def embed_dims(spark: SparkSession, sf_dir: str, k: int | None = None) -> UncertainDB:
    """u7: vectors by dimension; with ``k`` an ablation on the first k dimensions (u7k8: eight)."""
    vector = F.col("embedding") if k is None else F.slice("embedding", 1, k)
    rows = table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("tid"), F.posexplode(vector).alias("d", "x"))
    return UncertainDB(rows.select("tid", F.concat(F.lit("d"), F.lpad((F.col("d") + 1).cast("string"), 2, "0")).alias("item"), (1 / (1 + F.exp(-8 * F.col("x").cast("double")))).alias("p")))


def _terms(rows: DataFrame) -> UncertainDB:
    words = rows.select("tid", F.explode(F.split(F.lower("text"), r"[^\p{L}]+")).alias("item")).where("item <> ''")
    return UncertainDB(words.groupBy("tid", "item").agg((1 - F.pow(F.lit(0.5), F.count("*"))).alias("p")).where("p > 0"))


def doc_terms(spark: SparkSession, sf_dir: str) -> UncertainDB:
    """u8: documents by term."""
    return _terms(table(spark, sf_dir, "documents").select(F.col("doc_id").alias("tid"), "text"))


def conv_terms(spark: SparkSession, sf_dir: str) -> UncertainDB:
    """u9: conversations by term."""
    return _terms(table(spark, sf_dir, "conversations").select(F.col("conv_id").alias("tid"), "text"))


def basket_part(spark: SparkSession, sf_dir: str) -> UncertainDB:
    """u10: orders by part, repeated lines combined as independent chances."""
    p = 0.98 - 4 * F.col("l_discount")
    return UncertainDB(table(spark, sf_dir, "lineitem").groupBy(F.col("l_orderkey").alias("tid"), F.col("l_partkey").cast("string").alias("item")).agg((1 - F.product(1 - p)).alias("p")))


def page_tags(spark: SparkSession, sf_dir: str) -> UncertainDB:
    """u12: pages by tag name."""
    tags = table(spark, sf_dir, "pages").select(F.col("page_id").alias("tid"), F.explode(F.regexp_extract_all("html", F.lit("<([a-zA-Z][a-zA-Z0-9]*)"), 1)).alias("tag"))
    return UncertainDB(tags.groupBy("tid", F.lower("tag").alias("item")).agg((1 - F.pow(F.lit(0.5), F.count("*"))).alias("p")))


def clean_terms(spark: SparkSession, sf_dir: str) -> UncertainDB:
    """u13: documents of good quality that are not toxic, by term."""
    good = table(spark, sf_dir, "labels").where("quality = 1 and toxic = 0").select("doc_id")
    return _terms(table(spark, sf_dir, "documents").join(good, "doc_id", "left_semi").select(F.col("doc_id").alias("tid"), "text"))


def eight_dims(spark: SparkSession, sf_dir: str) -> UncertainDB:
    """u7k8: the first eight dimensions, for ablations against exhaustive SQL."""
    return embed_dims(spark, sf_dir, 8)


WORKLOADS = {"u1": basket_type, "u2": basket_brand, "u3": cust_brand, "u4": supp_type, "u5": user_event, "u6": userday_event, "u7": embed_dims, "u7k8": eight_dims, "u8": doc_terms, "u9": conv_terms, "u10": basket_part, "u12": page_tags, "u13": clean_terms}
