"""The uncertain table: a long relation (tid, item, p)."""

from __future__ import annotations

from functools import cached_property

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

COMBINE = ("max", "noisy_or", "last")


class UncertainDB:
    """Transactions whose items exist independently with given probabilities.

    ``df`` has tid (long), item (string) and p (double), unique by (tid, item). ``n`` counts all transactions, also empty ones; by
    default those that list an item.
    """

    def __init__(self, df: DataFrame, n: int | None = None) -> None:
        self.df, self._n = df.select("tid", "item", "p"), n

    @classmethod
    def from_long(cls, df: DataFrame, tid: str = "tid", item: str = "item", p: str = "p", combine: str = "max", mode: str = "strict", n: int | None = None, order_by: str | None = None) -> UncertainDB:
        """Validated input: null or non-positive p means absent; p over 1 or NaN is an error (``strict``) or clipped; duplicates are combined
        (``last``: by the column ``order_by``, ties by the larger p, since rows of a table have no order of their own)."""
        if combine not in COMBINE or mode not in ("strict", "clip"):
            raise ValueError("unknown combine or mode")
        if (combine == "last") != (order_by is not None):
            raise ValueError("combine='last' needs order_by, and only it does")
        p_col = F.col(p).cast("double")
        bad = F.isnan(p_col) | (p_col > 1)
        value = F.when(bad, F.raise_error(F.concat(F.lit("probability out of range: "), p_col.cast("string")))).otherwise(p_col) if mode == "strict" else F.when(~F.isnan(p_col), F.least(p_col, F.lit(1.0)))
        rows = df.select(F.col(tid).cast("long").alias("tid"), F.col(item).cast("string").alias("item"), value.cast("double").alias("p"), (F.col(order_by) if order_by else F.lit(None)).alias("o")).where("tid is not null and item is not null and p > 0")
        if combine == "max":
            folded = F.max("p")
        elif combine == "last":
            folded = F.max_by("p", F.struct("o", "p"))
        else:  # 1 - prod(1 - p), with p = 1 apart because its logarithm is infinite
            folded = F.when(F.max("p") >= 1, F.lit(1.0)).otherwise(1 - F.exp(F.sum(F.log1p(-F.when(F.col("p") < 1, F.col("p"))))))
        return cls(rows.groupBy("tid", "item").agg(folded.alias("p")), n)

    @classmethod
    def from_tuple_uncertain(cls, df: DataFrame, tid: str = "tid", items: str = "items", p: str = "p", **kwargs) -> UncertainDB:
        """The tuple model: all items of a transaction share its probability. Validated as ``from_long`` does; mine it with ``tuple_model``."""
        rows = df.select(F.col(tid).alias("tid"), F.explode(F.array_distinct(items)).alias("item"), F.col(p).alias("p"))
        return cls.from_long(rows, **kwargs)

    @cached_property
    def n(self) -> int:
        return self._n if self._n is not None else self.df.select("tid").distinct().count()

    def horizontal(self) -> DataFrame:
        """(tid, items array<struct<item, p>>), sorted by item."""
        return self.df.groupBy("tid").agg(F.sort_array(F.collect_list(F.struct("item", "p"))).alias("items"))

    def vertical(self) -> DataFrame:
        """(item, entries array<struct<tid, p>>), for single tasks; an item's list is as long as its support."""
        return self.df.groupBy("item").agg(F.sort_array(F.collect_list(F.struct("tid", "p"))).alias("entries"))

    def first(self, share: float) -> UncertainDB:
        """The first transactions by id, as experiments on growing sizes take them."""
        keep = max(1, int(self.n * share))
        tids = self.df.select("tid").distinct().orderBy("tid").limit(keep).agg(F.max("tid")).first()[0]
        return UncertainDB(self.df.where(F.col("tid") <= tids), keep)
