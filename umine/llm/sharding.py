"""Sharding by longest-processing-time scheduling.

Rows with equal texts form a group that must stay together. Groups sorted by size go, largest first, to the least-loaded
shard, which a heap yields. Groups of one size are interchangeable, so the driver schedules classes of equal size: what it
holds is one row for each distinct size of a group, at most the square root of twice the bytes of all texts (14 million for
100 TB), whatever the number of groups. The shards of a class are then given to its groups by their rank.

Edge cases: a null text has no bytes and counts as equal to the empty text; a null id is an ordinary row; repeated rows each
get a slot; an empty table gives no rows. Columns other than the two named are ignored.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import cut

BROADCAST_ROWS = 200_000


def schedule(classes: Iterable[tuple[int, int]], shards: int) -> Iterator[tuple[int, list[int], list[int]]]:
    """For each class (size, number of groups), by size descending: (size, shards, ends), where the groups of ranks below ends[i], and
    not below ends[i - 1], go to shards[i]. Each group goes to the least load, then the lowest shard.

    Groups of one size fill the shards up to a common level, which is found by bisection; the few that are left come from the heap.
    """
    loads = [0] * shards
    for size, n in sorted(classes, reverse=True):
        got = [0] * shards
        if n > shards:
            filled = lambda level: sum(max(0, (level - x) // size + 1) for x in loads)
            low, high = min(loads) - 1, min(loads) + size * n
            while high - low > 1:
                middle = (low + high) // 2
                low, high = (middle, high) if filled(middle) <= n else (low, middle)
            got = [max(0, (low - x) // size + 1) for x in loads]
        heap = [(x + size * k, s) for s, (x, k) in enumerate(zip(loads, got, strict=True))]
        heapq.heapify(heap)
        for _ in range(n - sum(got)):
            load, s = heap[0]
            got[s] += 1
            heapq.heapreplace(heap, (load + size, s))
        used = [s for s in range(shards) if got[s]]
        ends, at = [], 0
        for s in used:
            at += got[s]
            ends.append(at)
            loads[s] += size * got[s]
        yield size, used, ends


def shard_documents(docs: DataFrame, shards: int = 16, id_col: str = "doc_id", text_col: str = "text", cell_rows: int = 20_000, hot: int = 4096) -> DataFrame:
    """(doc_id, size, text_crc32, shard, slot): near-equal bytes, equal texts together, gapless slots from 0 in each shard.

    Ranks and slots are counted in cells of about ``cell_rows`` rows, whose sizes are summed up before. Texts with at least
    1/``hot`` of all rows (so at most ``hot`` texts) are joined by broadcast, the others by a shuffle.
    """
    spark = docs.sparkSession
    text = F.coalesce(F.col(text_col), F.lit(""))
    rows = docs.select(F.col(id_col).alias("doc_id"), (F.octet_length(text).cast("long") + 1).alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"), F.unhex(F.md5(text.cast("binary"))).alias("digest"))
    rows = cut(rows.withColumn("row", F.monotonically_increasing_id()))
    groups = cut(rows.groupBy("digest").agg(F.sum("size").alias("bytes"), F.count("*").alias("copies")))
    classes = groups.groupBy("bytes").agg(F.count("*").alias("n"), F.sum("copies").alias("copies")).toArrow()
    n = sum(classes.column("copies").to_pylist())
    counted = dict(zip(classes.column("bytes").to_pylist(), classes.column("n").to_pylist(), strict=True))
    planned = list(schedule(counted.items(), shards))
    columns = ([p[i] for p in planned] for i in range(3))
    types = (pa.int64(), pa.list_(pa.int32()), pa.list_(pa.int64()))
    plan = pa.table([pa.array(c, t) for c, t in zip(columns, types, strict=True)] + [pa.array([-(-p[2][-1] // cell_rows) for p in planned], pa.int64())], names=["bytes", "shards", "ends", "cells"])
    plan = spark.createDataFrame(plan) if planned else spark.createDataFrame([], "bytes long, shards array<int>, ends array<long>, cells long")
    at = groups.join(F.broadcast(plan) if len(planned) <= BROADCAST_ROWS else plan, "bytes").withColumn("cell", F.pmod(F.xxhash64("digest"), F.col("cells")))
    at = _numbered(at, ["bytes", "cell"], ["bytes"], "cell", ["digest"])
    placed = cut(at.select("digest", "copies", F.element_at("shards", F.size(F.filter("ends", lambda e: e <= F.col("number"))) + 1).alias("shard")))
    often = F.col("copies") * hot >= n
    many = F.broadcast(placed.where(often).select("digest", "shard"))
    own = rows.join(many, "digest").unionByName(rows.join(many, "digest", "left_anti").join(placed.where(~often).select("digest", "shard"), "digest"))
    own = own.withColumn("cell", F.pmod(F.xxhash64("row"), F.lit(max(1, n // (shards * cell_rows)))))
    return _numbered(own, ["shard", "cell"], ["shard"], "cell", ["doc_id", "text_crc32", "row"]).select("doc_id", "size", "text_crc32", "shard", F.col("number").alias("slot"))


def _numbered(df: DataFrame, part: list[str], whole: list[str], cell: str, order: list[str]) -> DataFrame:
    """With ``number``, from 0 without gaps among the rows of equal ``whole``: in cells first, then by sums of the cells before."""
    before = df.groupBy(*part).count()
    before = before.select(*part, (F.sum("count").over(Window.partitionBy(*whole).orderBy(cell)) - F.col("count")).alias("before"))
    inner = df.withColumn("number", F.row_number().over(Window.partitionBy(*part).orderBy(*order)))
    return inner.join(before, part).withColumn("number", F.col("before") + F.col("number") - 1).drop("before")
