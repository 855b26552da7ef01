"""Covers: the found maximal itemsets as bitmaps, and containment between tables of itemsets."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


class CoverSet:
    """Append-only collection of itemsets of ranks. A test looks only at covers that hold the rarest member (the lowest rank)."""

    def __init__(self) -> None:
        self.masks: list[int] = []
        self.by_item: dict[int, list[int]] = {}

    @staticmethod
    def mask(ranks) -> int:
        m = 0
        for r in ranks:
            m |= 1 << r
        return m

    def add(self, ranks) -> None:
        m = self.mask(ranks)
        for r in ranks:
            self.by_item.setdefault(r, []).append(m)
        self.masks.append(m)

    def cover_of(self, ranks) -> int | None:
        """A cover that holds all of ``ranks``, or None."""
        m = self.mask(ranks)
        return next((c for c in (self.by_item.get(min(ranks), ()) if ranks else self.masks) if m & c == m), None)

    def covers(self, ranks) -> bool:
        return self.cover_of(ranks) is not None

    def __len__(self) -> int:
        return len(self.masks)


def _candidate_supersets(itemsets: DataFrame, column: str, *carry: str) -> DataFrame:
    """(_id, _x, _y, and of both sides the columns ``carry``) of itemsets and larger ones that hold their rarest member.

    Each itemset is looked up by its rarest member only, against supersets listed under each of theirs.
    """
    rows = itemsets.select("_id", column, *carry)
    members = rows.select("_id", column, *carry, F.explode(column).alias("_m"))
    frequency = members.groupBy("_m").count()
    rarest = members.join(frequency, "_m").groupBy("_id").agg(F.min_by("_m", F.struct("count", "_m")).alias("_m"))
    asked = rows.select("_id", F.col(column).alias("_x"), *[F.col(c).alias(f"_x_{c}") for c in carry]).join(rarest, "_id")
    bigger = members.select("_m", F.col(column).alias("_y"), *[F.col(c).alias(f"_y_{c}") for c in carry])
    return asked.join(bigger, "_m").where((F.size("_y") > F.size("_x")) & (F.size(F.array_except("_x", "_y")) == 0))


def maximal_only(itemsets: DataFrame, column: str = "itemset") -> DataFrame:
    """Rows whose itemset (sorted array) has no proper superset among the others: a containment join on the rarest member."""
    rows = itemsets.withColumn("_id", F.xxhash64(column)).persist()  # read four times
    covered = _candidate_supersets(rows, column).select("_id").distinct()
    return rows.join(covered, "_id", "left_anti").drop("_id")


def closed_only(itemsets: DataFrame, column: str = "itemset", support: str = "sup") -> DataFrame:
    """Itemsets without a proper superset of equal support (exact data), by the same join."""
    rows = itemsets.withColumn("_id", F.xxhash64(column)).persist()
    larger = _candidate_supersets(rows, column, support).where(F.col(f"_x_{support}") == F.col(f"_y_{support}")).select("_id").distinct()
    return rows.join(larger, "_id", "left_anti").drop("_id")


def covers(mpfi: DataFrame, queries: DataFrame, column: str = "itemset") -> DataFrame:
    """(itemset, frequent) of every query: frequent if and only if a maximal itemset holds it; the data are not read."""
    asked = queries.select(column).distinct()
    cover = mpfi.select(F.explode(column).alias("_m"), F.col(column).alias("_y"))
    hit = asked.withColumn("_m", F.element_at(column, 1)).join(cover, "_m").where(F.size(F.array_except(column, "_y")) == 0).select(column).distinct()
    return asked.join(hit.withColumn("frequent", F.lit(True)), column, "left").fillna(False, ["frequent"])
