"""Readers, writers, the synthetic generator, and states of searches."""

from __future__ import annotations

import hashlib
import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import UncertainDB


def read_long(spark: SparkSession, path: str, fmt: str = "parquet", schema: str = "tid long, item string, p double", **kwargs) -> UncertainDB:
    """Long rows from parquet, orc, csv or json; csv and json are read with the given schema, never inferred."""
    reader = spark.read if fmt in ("parquet", "orc") else spark.read.schema(schema)
    return UncertainDB.from_long(reader.format(fmt).load(path), **kwargs)


def read_horizontal(spark: SparkSession, path: str, fmt: str = "parquet", **kwargs) -> UncertainDB:
    """Rows (tid, items array<struct<item, p>>)."""
    rows = spark.read.format(fmt).load(path).select("tid", F.explode("items").alias("x"))
    return UncertainDB.from_long(rows.select("tid", "x.item", "x.p"), **kwargs)


def read_sparse_text(spark: SparkSession, path: str, **kwargs) -> UncertainDB:
    """Lines ``tid item:p item:p ...``."""
    parts = spark.read.text(path).select(F.split(F.trim("value"), r"\s+").alias("v")).where(F.size("v") > 1)
    rows = parts.select(F.element_at("v", 1).cast("long").alias("tid"), F.explode(F.slice("v", 2, F.size("v"))).alias("x"))
    return UncertainDB.from_long(rows.select("tid", F.regexp_extract("x", r"^(.*):[^:]*$", 1).alias("item"), F.regexp_extract("x", r":([^:]*)$", 1).cast("double").alias("p")), **kwargs)


def _length_power(mean: float, low: int, high: int) -> float:
    """The power a for which low + floor((high - low + 1) * u ** a) has the given mean, for uniform u: by bisection on the exact mean."""
    k = high - low + 1
    expected = lambda a: low + sum(1 - (j / k) ** (1 / a) for j in range(1, k))
    lo, hi = 1e-3, 1e6
    for _ in range(100):
        mid = math.sqrt(lo * hi)
        lo, hi = (mid, hi) if expected(mid) > mean else (lo, mid)
    return math.sqrt(lo * hi)


def synth(spark: SparkSession, n: int, items: int, mean_len: float, mean: float, var: float, seed: int = 1, force: str = "clip", min_len: int = 1, max_len: int | None = None, skew: float = 1.0) -> UncertainDB:
    """Random transactions of given least, mean and greatest length, whose probabilities are Gaussian before they are forced into (0, 1],
    by clipping or by redrawing.

    All values are functions of (tid, position, seed), so any partitioning gives the same table, without a shuffle. Lengths are a power of
    evenly spread numbers, which gives their mean; the first two transactions have the least and the greatest length. The items of a transaction
    of length l come one from each of l equal ranges, so they are distinct; ``skew`` over 1 prefers the low end of a range.
    """
    if force not in ("clip", "redraw"):
        raise ValueError("force must be clip or redraw")
    max_len = min(items, max_len or int(8 * mean_len))
    if not 1 <= min_len <= mean_len <= max_len:
        raise ValueError("lengths must satisfy 1 <= min_len <= mean_len <= max_len <= items")
    uniform = lambda *c: (F.pmod(F.xxhash64(*c, F.lit(seed)), F.lit(1 << 40)).cast("double") + 0.5) / (1 << 40)
    rows = spark.range(n).select(F.col("id").alias("tid"))
    if min_len == max_len:
        length = F.lit(min_len)
    else:
        even = F.pmod(F.pmod(F.col("tid"), F.lit(1 << 22)) * (math.sqrt(5) - 1) / 2, F.lit(1.0))
        drawn = min_len + F.floor((max_len - min_len + 1) * F.pow(even, F.lit(_length_power(mean_len, min_len, max_len))))
        length = F.when(F.col("tid") == 0, min_len).when(F.col("tid") == 1, max_len).otherwise(F.least(drawn, F.lit(max_len)))
    rows = rows.withColumn("l", length.cast("long")).withColumn("k", F.explode(F.sequence(F.lit(0).cast("long"), F.col("l") - 1)))
    low, high = (F.floor((F.col("k") + j) * items / F.col("l")) for j in (0, 1))
    item = low + F.floor(F.pow(uniform("tid", "k", F.lit("item")), F.lit(skew)) * (high - low))
    rows = rows.withColumn("item", F.concat(F.lit("i"), item.cast("string")))

    def gauss(t: int):
        u, v = uniform("tid", "k", F.lit(f"u{t}")), uniform("tid", "k", F.lit(f"v{t}"))
        return F.lit(mean) + F.lit(math.sqrt(var)) * F.sqrt(-2 * F.log(u)) * F.cos(2 * math.pi * v)

    if force == "clip":
        p = F.greatest(F.lit(0.001), F.least(F.lit(1.0), gauss(0)))
    else:
        draws = [gauss(t) for t in range(8)]
        p = F.coalesce(*[F.when((d > 0) & (d <= 1), d) for d in draws], F.lit(min(1.0, max(0.001, mean))))
    return UncertainDB(rows.withColumn("p", p), n)


def write(udb: UncertainDB, path: str, layout: str = "plain", bands: int = 16) -> None:
    """Parquet: ``plain``, or ``bands``: items dealt to directories by hash and sorted in their files, so that readers of few items skip
    other directories (``read_items``) and, by the files' statistics, most row groups."""
    if layout == "bands":
        udb.df.withColumn("band", _band(F.col("item"), bands)).repartition("band", F.pmod(F.xxhash64("tid"), F.lit(8))).sortWithinPartitions("band", "item").write.mode("overwrite").partitionBy("band").parquet(path)
    else:
        udb.df.write.mode("overwrite").parquet(path)


def _band(item, bands: int):
    return F.pmod(F.xxhash64(item), F.lit(bands)).cast("int")


def read_items(spark: SparkSession, path: str, items: list[str], bands: int = 16) -> UncertainDB:
    """Rows of some items from a table written in ``bands``: only their directories are read. n is not known from them: give it to later steps."""
    wanted = spark.createDataFrame([(i,) for i in items], "item string").select(_band(F.col("item"), bands).alias("b")).distinct().collect()
    rows = spark.read.parquet(path).where(F.col("band").isin([r["b"] for r in wanted]) & F.col("item").isin(items))
    return UncertainDB(rows.select("tid", "item", "p"))


def write_bucketed(udb: UncertainDB, name: str, buckets: int = 64) -> None:
    """A table bucketed and sorted by tid: later joins and scans by transaction need no exchange."""
    udb.df.write.mode("overwrite").bucketBy(buckets, "tid").sortBy("tid").saveAsTable(name)


def write_result(result, path: str, fmt: str = "parquet") -> None:
    for name in ("mpfi", "tree", "metrics"):
        df: DataFrame = getattr(result, name)
        if fmt == "csv":
            df = df.select(*[F.array_join(c, "|").alias(c) if t.startswith("array") else F.col(c) for c, t in df.dtypes])
        df.write.mode("overwrite").format(fmt).save(f"{path}/{name}")


class SearchState:
    """Outcomes of a search's batches, appended to a folder as numbered steps; a later run replays whole steps and goes on from there.

    A step holds what its batch changed: how many open nodes stayed, which came, and the covers found. Each step is one file, so a step
    that was cut short is not seen. ``run`` describes the data and parameters: a folder of another run raises.
    """

    SCHEMA = "run string, step int, kind string, place long, ranks array<int>, partners array<int>"

    def __init__(self, spark: SparkSession, path: str, run: str) -> None:
        self.spark, self.path, self.run, self.step = spark, path, hashlib.sha256(run.encode()).hexdigest(), 0

    def save(self, kept: int, fresh: list[tuple[tuple[int, ...], list[int]]], covers: list[tuple[int, ...]]) -> None:
        self.step += 1
        rows = [("step", kept, [], [])] + [("open", i, list(r), list(p)) for i, (r, p) in enumerate(fresh)] + [("cover", i, list(c), []) for i, c in enumerate(covers)]
        order = [(self.run, self.step, *r) for r in rows]
        self.spark.createDataFrame(order, self.SCHEMA).coalesce(1).write.mode("append").parquet(self.path)

    def load(self) -> tuple[list, list] | None:
        """(open nodes, covers) after the last step; None where nothing is stored."""
        folder = self.spark._jvm.org.apache.hadoop.fs.Path(self.path)
        if not folder.getFileSystem(self.spark._jsc.hadoopConfiguration()).exists(folder):
            return None
        rows = self.spark.read.schema(self.SCHEMA).parquet(self.path).orderBy("step", F.desc("kind"), "place").collect()
        if not rows:
            return None
        if {r.run for r in rows} != {self.run}:
            raise ValueError(f"{self.path} holds the state of another search")
        pending, covers = [], []
        for r in rows:  # by step: first "step", then "open", then "cover"
            if r.kind == "step":
                del pending[r.place :]
            elif r.kind == "open":
                pending.append((tuple(r.ranks), list(r.partners)))
            else:
                covers.append(tuple(r.ranks))
        self.step = rows[-1].step
        return pending, covers
