"""Support, expected support and exact distributions over whole tables."""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import bounds, pmf
from ..model import UncertainDB
from ..params import MiningParams


def item_stats(udb: UncertainDB) -> DataFrame:
    """(item, sup, esup, var) in one aggregation with partial sums."""
    return udb.df.groupBy("item").agg(F.count("*").alias("sup"), F.sum("p").alias("esup"), F.sum(F.col("p") * (1 - F.col("p"))).alias("var"))


def itemset_prob(udb: UncertainDB, itemset: Sequence[str]) -> DataFrame:
    """(tid, p): probability that the whole itemset is in each transaction that lists it; the item filter reaches the scan."""
    items = sorted(set(itemset))
    return udb.df.where(F.col("item").isin(items)).groupBy("tid").agg(F.count("*").alias("k"), F.product("p").alias("p")).where(F.col("k") == len(items)).select("tid", "p")


def candidates(spark: SparkSession, itemsets: Sequence[Sequence[str]]) -> DataFrame:
    return spark.createDataFrame([(i, sorted(set(s))) for i, s in enumerate(itemsets)], "cand_id int, itemset array<string>")


def memberships(udb: UncertainDB, cands: DataFrame) -> DataFrame:
    """(cand_id, tid, p) of every candidate in every transaction that lists it, by joins; for a modest number of candidates."""
    members = cands.select("cand_id", F.size("itemset").alias("k"), F.explode("itemset").alias("item"))
    return udb.df.join(members, "item").groupBy("cand_id", "k", "tid").agg(F.count("*").alias("c"), F.product("p").alias("p")).where("c = k").select("cand_id", "tid", "p")


def expected_support(udb: UncertainDB, cands: DataFrame) -> DataFrame:
    """(itemset, sup, esup)."""
    got = memberships(udb, cands).groupBy("cand_id").agg(F.count("*").alias("sup"), F.sum("p").alias("esup"))
    return cands.join(got, "cand_id", "left").select("itemset", F.coalesce("sup", F.lit(0)).alias("sup"), F.coalesce("esup", F.lit(0.0)).alias("esup"))


def support(udb: UncertainDB, cands: DataFrame) -> DataFrame:
    return expected_support(udb, cands).select("itemset", "sup")


def pair_stats(udb: UncertainDB) -> DataFrame:
    """(a, b, sup, esup, var) of all pairs a < b that share a transaction: a self-join on tid (quadratic in a transaction's length; the engine's
    skew join splits a very long transaction)."""
    a, b = udb.df.select("tid", F.col("item").alias("a"), F.col("p").alias("pa")), udb.df.select("tid", F.col("item").alias("b"), F.col("p").alias("pb"))
    return a.join(b, "tid").where("a < b").groupBy("a", "b").agg(F.count("*").alias("sup"), F.sum(F.col("pa") * F.col("pb")).alias("esup"), F.sum(F.col("pa") * F.col("pb") * (1 - F.col("pa") * F.col("pb"))).alias("var"))


def triple_stats(udb: UncertainDB) -> DataFrame:
    """(a, b, c, sup, esup) of all triples a < b < c that share a transaction: two self-joins on tid, of one partitioning."""
    side = lambda x: udb.df.select("tid", F.col("item").alias(x), F.col("p").alias(f"p{x}"))
    rows = side("a").join(side("b"), "tid").where("a < b").join(side("c"), "tid").where("b < c")
    return rows.groupBy("a", "b", "c").agg(F.count("*").alias("sup"), F.sum(F.col("pa") * F.col("pb") * F.col("pc")).alias("esup"))


# --- exact distributions ----------------------------------------------------------------------------------------------

#: Mass that a windowed distribution may drop at each merge, and what rounding may add to a tail.
EPS, ROUNDING = 1e-12, 1e-12


def distributed_pmf(rows: DataFrame, key: str = "key", p: str = "p", eps: float = 0.0, salts: int = 16) -> DataFrame:
    """(key, offset, pmf, lost): windows of the distributions, by convolution of partial ones, and the mass that was dropped in all.

    Each Arrow batch folds its rows into one partial distribution for each key; two rounds, salted then whole, merge them, so no
    task holds a key's rows. With ``eps`` ends of that mass are cut at each step (memory grows as the standard deviation).
    """

    def windows(ps: np.ndarray) -> tuple[int, np.ndarray, float]:
        return pmf.windowed(ps, eps) if eps else (0, pmf.tree(ps), 0.0)

    def partial(batches):
        for batch in batches:
            frame = batch.to_pandas()
            out = [(k, int(salt), *windows(g["p"].to_numpy())) for (k, salt), g in frame.groupby(["key", "salt"], sort=False)]
            yield pa.RecordBatch.from_pandas(pd.DataFrame(out, columns=["key", "salt", "offset", "pmf", "lost"]), schema=pa.schema([("key", batch.schema.field(0).type), ("salt", pa.int32()), ("offset", pa.int64()), ("pmf", pa.list_(pa.float64())), ("lost", pa.float64())]), preserve_index=False)

    def merged(frame: pd.DataFrame) -> pd.DataFrame:
        parts = [(int(o), np.asarray(x), float(d)) for o, x, d in zip(frame["offset"], frame["pmf"], frame["lost"], strict=True)]
        parts.sort(key=lambda x: (len(x[1]), x[0]))
        while len(parts) > 1:
            parts = [pmf.merge(parts[i], parts[i + 1], eps) if i + 1 < len(parts) else parts[i] for i in range(0, len(parts), 2)]
        return pd.DataFrame({"key": [frame["key"].iloc[0]], "salt": [0], "offset": [parts[0][0]], "pmf": [parts[0][1]], "lost": [parts[0][2]]})

    kind = rows.schema[key].dataType.simpleString()
    schema = f"key {kind}, salt int, offset long, pmf array<double>, lost double"
    rows = rows.select(F.col(key).alias("key"), F.spark_partition_id().alias("part"), F.col(p).alias("p")).select("key", F.pmod("part", F.lit(salts)).cast("int").alias("salt"), "p")
    first = rows.mapInArrow(partial, schema)
    salted = first.groupBy("key", "salt").applyInPandas(merged, schema)
    return salted.groupBy("key").applyInPandas(merged, schema).select(F.col("key").alias(key), "offset", "pmf", "lost")


def certified_tails(rows: DataFrame, key: str, lam: int, tau: float, eps: float = EPS) -> DataFrame:
    """(key, tail, psup, certain) of rows (key, p): from windows where what they dropped can change neither the decision at ``tau`` nor psup.

    The true tail lies between the window's and that plus the dropped mass. Keys whose decision or psup this leaves open are not ``certain``.
    """

    def ends(batches):
        for batch in batches:
            out = [pmf.ends(np.asarray(x), int(o), lam, tau, float(lost) + ROUNDING) for o, x, lost in zip(*(batch.column(i).to_pylist() for i in (1, 2, 3)), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([x[0] for x in out], pa.float64()), pa.array([x[1] for x in out], pa.int64()), pa.array([x[2] for x in out], pa.bool_())], [key, "tail", "psup", "certain"])

    kind = rows.schema[key].dataType.simpleString()
    return distributed_pmf(rows, key, eps=eps).mapInArrow(ends, f"{key} {kind}, tail double, psup long, certain boolean")


def charfn_tail(histogram: DataFrame, lam: int, key: str = "key", most: float = 2e9) -> DataFrame:
    """(key, tail): P(support >= lam) from rows (key, p, c) in SQL functions only, by the characteristic function's inverse transform.

    It makes a row for each frequency and distinct probability of a key; more than ``most`` in all raise, since ``distributed_pmf`` is then cheaper.
    """
    cost = histogram.groupBy(key).agg((F.sum("c").cast("double") * F.count("*")).alias("x")).agg(F.sum("x")).first()[0] or 0
    if cost > most:
        raise ValueError(f"{cost:.0f} rows: use distributed_pmf")
    sizes = histogram.groupBy(key).agg(F.sum("c").alias("n"))
    w = (F.lit(2 * np.pi) * F.col("j")) / (F.col("n") + 1)
    grid = sizes.select(key, "n", F.explode(F.sequence(F.lit(0).cast("long"), F.col("n"))).alias("j")).withColumn("w", w)
    re, im = 1 - F.col("p") + F.col("p") * F.cos("w"), F.col("p") * F.sin("w")
    logs = grid.join(histogram, key).groupBy(key, "n", "j", "w").agg(F.sum(F.col("c") * F.log(F.greatest(F.sqrt(re * re + im * im), F.lit(1e-300)))).alias("m"), F.sum(F.col("c") * F.atan2(im, re)).alias("a"))
    # Sum of e^(-iwk) for k = lam..n, as a product of a phase and a ratio of sines.
    half = F.col("w") / 2
    ratio = F.when(F.col("j") == 0, F.col("n") + 1 - lam).otherwise(F.sin(half * (F.col("n") + 1 - lam)) / F.sin(half))
    term = F.exp("m") * ratio * F.cos(F.col("a") - half * (F.col("n") + lam))
    got = logs.groupBy(key).agg((F.sum(term) / F.max(F.col("n") + 1)).alias("tail"), F.max("n").alias("n"))
    return got.select(key, F.when(F.col("n") < lam, 0.0).otherwise(F.greatest(F.lit(0.0), F.least(F.lit(1.0), "tail"))).alias("tail"))


def prob_support(udb: UncertainDB, cands: DataFrame, tau: float) -> DataFrame:
    """(itemset, psup): exact. Windowed distributions settle nearly all; whole ones those whose window leaves psup open."""
    rows = memberships(udb, cands)
    first = certified_tails(rows, "cand_id", 1, tau).persist()
    open_ids = first.where("not certain").select("cand_id")
    got = first.where("certain").select("cand_id", "psup")
    if open_ids.limit(1).count():
        got = got.unionByName(certified_tails(rows.join(open_ids, "cand_id", "left_semi"), "cand_id", 1, tau, 0.0).select("cand_id", "psup"))
    return cands.join(got, "cand_id", "left").select("itemset", F.coalesce("psup", F.lit(0)).cast("long").alias("psup"))


def is_frequent(udb: UncertainDB, itemset: Sequence[str], params: MiningParams) -> bool:
    """Whether one itemset is frequent with a probability above tau: count, range, and only then its distribution."""
    lam = params.resolve(udb.n).min_sup
    rows = itemset_prob(udb, itemset).select(F.lit(0).alias("cand_id"), "p").persist()
    try:
        sup, esup = rows.agg(F.count("*"), F.coalesce(F.sum("p"), F.lit(0.0))).first()
        decision = bounds.decide_value(sup, esup, lam, params.tau, params.bounds)
        if decision != "UNDECIDED":
            return decision == "FREQ_LB"
        got = certified_tails(rows, "cand_id", lam, params.tau).first()
        if not got.certain:
            got = certified_tails(rows, "cand_id", lam, params.tau, 0.0).first()
        return got.tail > params.tau
    finally:
        rows.unpersist()


# --- evaluators: what a search asks of the data -----------------------------------------------------------------------


class LocalEvaluator:
    """Items as sorted arrays of tids and probabilities, in one task. ``tuple_model``: an itemset's probability is its transaction's.

    Entries of larger itemsets are kept up to ``keep_bytes``, distributions that a search retains up to ``keep`` states in all; those beyond
    are recomputed, with equal results. ``peak`` is the most bytes that entries and distributions have held together.
    """

    def __init__(self, vertical: dict[int, tuple[np.ndarray, np.ndarray]], tuple_model: bool = False, keep: int = 8_000_000, keep_bytes: int = 256 << 20, exact: str = "tree") -> None:
        self.items = vertical
        self.store: dict[tuple[int, ...], tuple[np.ndarray, np.ndarray]] = {}
        self.tuple_model, self.longest, self.exact = tuple_model, 0, exact
        self.keep, self.held, self.kept = keep, 0, {}
        self.keep_bytes, self.stored = keep_bytes, 0
        self.fixed = self.peak = sum(t.nbytes + p.nbytes for t, p in vertical.values())

    def _hold(self, states: int = 0) -> None:
        self.peak = max(self.peak, self.fixed + self.stored + 8 * states)

    def entries(self, ranks: tuple[int, ...]) -> tuple[np.ndarray, np.ndarray]:
        known = len(ranks)
        while known > 1 and ranks[:known] not in self.store:
            known -= 1
        got = self.store[ranks[:known]] if known > 1 else self.items[ranks[0]]
        for k in range(known, len(ranks)):
            (t, p), (u, q) = got, self.items[ranks[k]]
            both, i, j = np.intersect1d(t, u, assume_unique=True, return_indices=True)
            got = both, p[i] if self.tuple_model else p[i] * q[j]
            size = got[0].nbytes + got[1].nbytes
            if self.stored + size > self.keep_bytes:
                self.store, self.stored = {}, 0
            self.store[ranks[: k + 1]] = got
            self.stored += size
        self._hold()
        return got

    def stats(self, sets: list[tuple[int, ...]]) -> list[tuple[int, float]]:
        return [(len(p), float(p.sum())) for _, p in map(self.entries, sets)]

    def tails(self, sets: list[tuple[int, ...]], lam: int, tau: float) -> list[tuple[float, int | None]]:
        """(P(support >= lam), probabilistic support, which methods of the tail alone leave None) of each."""
        out = []
        for s in sets:
            ps = self.entries(s)[1]
            values, counts = np.unique(ps, return_counts=True)
            how = choose_exact(len(ps), len(values), lam) if self.exact == "auto" else self.exact
            if how == "tail_dp" or how == "charfn":
                self.longest = max(self.longest, lam + 1 if how == "tail_dp" else len(ps) + 1)
                out.append((pmf.tail_dp(ps, lam) if how == "tail_dp" else pmf.charfn_tail(values, counts, lam), None))
                continue
            d = pmf.dp(ps) if how == "dp" else pmf.tree(ps)
            self.longest = max(self.longest, len(d))
            self._hold(2 * len(d))
            out.append((pmf.tail(d, lam), pmf.psup(d, tau)))
        self._hold(self.longest)
        return out

    def derived_tails(self, sets: list[tuple[int, ...]], parents: list[tuple[int, ...]], lam: int, tau: float) -> list[tuple[float, int, bool]]:
        """As ``tails``, and whether the distribution comes from that of a superset (``parents``) judged one level before.

        Factors that differ are divided out and folded in. With many of them the distribution is computed anew, and so it is if the
        tail is too close to ``tau`` to be told apart by a derived one.
        """
        before, self.kept, self.held = self.kept, {}, 0
        total, out = sum(map(len, before.values())), []
        for s, parent in zip(sets, parents, strict=True):
            d, derived = before.get(parent), False
            if d is not None:
                removed, added = self.changes(parent, s)
                n = len(d) + len(added)
                if len(removed) * max(1.0, np.log2(n)) ** 2 <= n:
                    d = pmf.update(d, removed, added)
                    derived = abs(pmf.tail(d, lam) - tau) > 1e-9
            if not derived:
                d = pmf.tree(self.entries(s)[1])
            if self.held + len(d) <= self.keep:
                self.kept[s] = d
                self.held += len(d)
            self.longest = max(self.longest, len(d))
            self._hold(total + self.held + len(d))
            out.append((pmf.tail(d, lam), pmf.psup(d, tau), derived))
        return out

    def changes(self, larger: tuple[int, ...], smaller: tuple[int, ...]) -> tuple[np.ndarray, np.ndarray]:
        """Factors of ``larger`` that its subset does not have, and the subset's factors in their place or new to it."""
        (t, p), (u, q) = self.entries(larger), self.entries(smaller)
        at = np.searchsorted(u, t)
        new = np.ones(len(u), bool)
        new[at] = q[at] != p
        return p[new[at]], q[new]


def choose_exact(n: int, distinct_p: int, lam: int) -> str:
    """The exact method of least work for one itemset: characteristic function for few distinct values, truncated steps for extreme
    thresholds, else divide and conquer."""
    steps = n * max(1.0, n.bit_length()) ** 2
    if lam <= 0 or lam > n or n * min(lam, n) <= steps and lam <= 64:
        return "tail_dp"
    return "charfn" if distinct_p * n < steps and distinct_p <= 16 else "tree"


class ClusterEvaluator:
    """Batches of candidates counted by one distributed scan each.

    ``rows`` is the ranked long table, dealt by tid once for the whole search. A task builds the columns that the batch needs
    for some transactions at a time and multiplies along shared prefixes; only partial sums leave it. A scan takes at most ``most``
    candidates, so what is broadcast stays bounded however large a level is.
    """

    longest = 0
    peak = 0

    def __init__(self, ranked: DataFrame, partitions: int | None = None, most: int = 8_192) -> None:
        self.most = most
        n = partitions or int(ranked.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        self.rows = ranked.repartition(n, "tid").sortWithinPartitions("tid").persist()
        self.scans = 0

    def close(self) -> None:
        self.rows.unpersist()

    def _scan(self, sets: list[tuple[int, ...]], emit: str, schema: str) -> DataFrame:
        self.scans += 1
        shared = self.rows.sparkSession.sparkContext.broadcast(sorted((s, i) for i, s in enumerate(sets)))
        needed = sorted({r for s in sets for r in s})

        def scan(batches):
            column = {r: k for k, r in enumerate(needed)}
            lookup = np.full((needed[-1] if needed else 0) + 2, -1)
            lookup[needed] = np.arange(len(needed))
            size = max(256, 4_000_000 // max(1, len(needed)))
            total = np.zeros((len(sets), 3))
            held: tuple | None = None

            def blocks():
                nonlocal held
                for batch in batches:
                    tid, rank, p = (batch.column(i).to_numpy(zero_copy_only=False) for i in range(3))
                    if held is not None:
                        tid, rank, p = (np.concatenate(x) for x in zip(held, (tid, rank, p), strict=True))
                    cut = int(np.searchsorted(tid, tid[-1])) if len(tid) else 0
                    held = tid[cut:], rank[cut:], p[cut:]
                    yield tid[:cut], rank[:cut], p[:cut]
                if held is not None:
                    yield held

            for tid, rank, p in blocks():
                at = lookup[np.minimum(rank, len(lookup) - 1)]
                keep = at >= 0
                tid, at, p = tid[keep], at[keep], p[keep]
                _, row = np.unique(tid, return_inverse=True)
                for lo in range(0, int(row[-1]) + 1 if len(row) else 0, size):
                    i, j = np.searchsorted(row, (lo, lo + size))
                    m = np.zeros((min(size, int(row[j - 1]) + 1 - lo), len(needed)))
                    m[row[i:j] - lo, at[i:j]] = p[i:j]
                    stack: list[tuple[int, np.ndarray]] = []
                    for s, c in shared.value:
                        k = 0
                        while k < len(stack) and k < len(s) and stack[k][0] == s[k]:
                            k += 1
                        del stack[k:]
                        for r in s[k:]:
                            v = m[:, column[r]]
                            stack.append((r, stack[-1][1] * v if stack else v))
                        v = stack[-1][1]
                        if emit == "sums":
                            total[c] += np.count_nonzero(v), v.sum(), (v * v).sum()
                        else:
                            x = v[v > 0]
                            if len(x):
                                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(x), c, np.int32)), pa.array(x)], ["cand_id", "p"])
            if emit == "sums" and total.any():
                c = np.flatnonzero(total[:, 0])
                yield pa.RecordBatch.from_arrays([pa.array(c.astype(np.int32)), pa.array(total[c, 0].astype(np.int64)), pa.array(total[c, 1]), pa.array(total[c, 2])], ["cand_id", "sup", "esup", "sq"])

        return self.rows.select("tid", "rank", "p").mapInArrow(scan, schema)

    def stats(self, sets: list[tuple[int, ...]]) -> list[tuple[int, float]]:
        out = []
        for lo in range(0, len(sets), self.most):
            some = sets[lo : lo + self.most]
            got = self._scan(some, "sums", "cand_id int, sup long, esup double, sq double").groupBy("cand_id").agg(F.sum("sup").alias("sup"), F.sum("esup").alias("esup")).collect()
            by = {r["cand_id"]: (r["sup"], r["esup"]) for r in got}
            out += [by.get(i, (0, 0.0)) for i in range(len(some))]
        return out

    def tails(self, sets: list[tuple[int, ...]], lam: int, tau: float) -> list[tuple[float, int]]:
        """By windowed distributions; once more by whole ones for itemsets that their windows leave open."""
        by: dict[int, tuple[float, int]] = {}
        for lo in range(0, len(sets), self.most):
            asked, eps = list(range(lo, min(lo + self.most, len(sets)))), EPS
            while asked:
                rows = certified_tails(self._scan([sets[i] for i in asked], "rows", "cand_id int, p double"), "cand_id", lam, tau, eps).collect()
                by |= {asked[r["cand_id"]]: (r["tail"], r["psup"]) for r in rows}
                asked, eps = ([asked[r["cand_id"]] for r in rows if not r["certain"]] if eps else []), 0.0
        return [by.get(i, (0.0, 0)) for i in range(len(sets))]
