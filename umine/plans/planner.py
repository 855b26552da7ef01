"""Cheap tests before costly ones, as separate plan stages, and the choice of an engine."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import bounds
from ..model import UncertainDB
from ..operators import miners, stats
from ..params import MiningParams
from ..store import cut


def staged_frequent(udb: UncertainDB, cands: DataFrame, params: MiningParams) -> DataFrame:
    """(itemset, sup, esup, decision, psup): count and range in plain predicates; only undecided rows reach the exact stage."""
    lam = params.resolve(udb.n).min_sup
    got = stats.expected_support(udb, cands).withColumn("decision", bounds.decide("sup", "esup", lam, params.tau, params.bounds)).persist()
    settled = got.where("decision <> 'UNDECIDED'").withColumn("psup", F.lit(None).cast("long"))
    left = got.where("decision = 'UNDECIDED'")
    numbered = cut(left.select(F.monotonically_increasing_id().alias("cand_id"), "itemset", "sup", "esup"))  # numbers that a lost executor cannot change
    exact = stats.prob_support(udb, numbered.select("cand_id", "itemset"), params.tau)
    done = numbered.join(exact, "itemset").select("itemset", "sup", "esup", F.when(F.col("psup") >= lam, "FREQ_EXACT").otherwise("INFREQ_EXACT").alias("decision"), "psup")
    return settled.unionByName(done)


def choose_engine(udb: UncertainDB, params: MiningParams, local_bytes: int = miners.LOCAL_BYTES, task_bytes: int = miners.TASK_BYTES) -> str:
    """The engine that ``mine(..., "auto")`` takes: by the counted size of what is left after the first pruning."""
    rows, most = miners.rank_items(udb, params, params.resolve(udb.n).min_sup).agg(F.coalesce(F.sum("sup"), F.lit(0)), F.coalesce(F.max("sup"), F.lit(0))).first()
    return miners.choose_engine(rows, most, udb.n, local_bytes, task_bytes)
