"""Functions for SQL users: ``register(spark)``."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import pmf


@F.pandas_udf(T.ArrayType(T.DoubleType()))
def support_pmf(ps: pd.Series) -> pd.Series:
    return ps.map(lambda x: pmf.tree(np.asarray(x, float)))


@F.pandas_udf(T.LongType())
def prob_support(ps: pd.Series, tau: pd.Series) -> pd.Series:
    return pd.Series([pmf.psup(pmf.tree(np.asarray(x, float)), t) for x, t in zip(ps, tau, strict=True)])


@F.pandas_udf(T.DoubleType())
def support_tail(ps: pd.Series, lam: pd.Series) -> pd.Series:
    return pd.Series([pmf.tail(pmf.tree(np.asarray(x, float)), int(t)) for x, t in zip(ps, lam, strict=True)])


@F.pandas_udf(T.LongType())
def psup_agg(p: pd.Series, tau: pd.Series) -> int:
    return pmf.psup(pmf.tree(p.to_numpy()), float(tau.iloc[0]))


@F.pandas_udf(T.DoubleType())
def tail_agg(p: pd.Series, lam: pd.Series) -> float:
    return pmf.tail(pmf.tree(p.to_numpy()), int(lam.iloc[0]))


def tail_dp_of(lam: int):
    """A grouped map (item, tail) by the truncated recurrence."""

    def tails(frame: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"item": [frame["item"].iloc[0]], "tail": [pmf.tail_dp(frame["p"].to_numpy(), lam)]})

    return tails


def pmf_variants(frame: pd.DataFrame) -> pd.DataFrame:
    """A grouped map: divide and conquer by leaf size and least length for the FFT, each against direct steps."""
    ps = np.sort(frame["p"].to_numpy())
    direct, out = pmf.dp(ps), []
    for leaf, fft_min in ((1, 8), (16, 64), (64, 512), (256, 32)):
        got = pmf.tree(ps, leaf, fft_min)
        out.append((frame["item"].iloc[0], leaf, fft_min, len(got), float(np.abs(got - direct).max())))
    return pd.DataFrame(out, columns=["item", "leaf", "fft_min", "n_states", "difference"])


class Subsets:
    """All subsets of up to ``longest`` members of a sorted array."""

    def eval(self, items: list[str], longest: int) -> Iterator[tuple[list[str]]]:
        from itertools import combinations

        items = sorted(set(items or []))
        for k in range(1, min(longest, len(items)) + 1):
            for c in combinations(items, k):
                yield (list(c),)


class MineMaximal:
    """Maximal itemsets of one group of rows given as arrays."""

    def eval(self, tids: list[int], items: list[str], ps: list[float], lam: int, tau: float) -> Iterator[tuple[list[str]]]:
        from ..operators.miners import depth_first
        from ..operators.stats import LocalEvaluator
        from ..params import MiningParams

        frame = pd.DataFrame({"tid": tids, "item": items, "p": ps})
        order = list(frame.groupby("item")["p"].sum().reset_index().sort_values(["p", "item"])["item"])
        vertical = {i: (g["tid"].to_numpy(), g["p"].to_numpy()) for i, g in ((order.index(k), g.sort_values("tid")) for k, g in frame.groupby("item"))}
        for ranks in depth_first(LocalEvaluator(vertical), len(order), lam, MiningParams(min_sup=lam, tau=tau)).maximal:
            yield (sorted(order[r] for r in ranks),)


def register(spark: SparkSession) -> None:
    for f in ("support_pmf", "prob_support", "support_tail", "psup_agg", "tail_agg"):
        spark.udf.register(f, globals()[f])
    spark.udtf.register("subsets", F.udtf(Subsets, returnType="itemset array<string>"))
    spark.udtf.register("mine_maximal", F.udtf(MineMaximal, returnType="itemset array<string>"))
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION chernoff_lower(esup DOUBLE, tau DOUBLE) RETURNS DOUBLE RETURN greatest(0D, esup - sqrt(esup * (-2 * log1p(-tau))))")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION chernoff_upper(esup DOUBLE, tau DOUBLE) RETURNS DOUBLE RETURN esup + (-ln(tau) + sqrt(ln(tau) * ln(tau) - 8 * esup * ln(tau))) / 2")
