"""Search for (maximal) probabilistic frequent itemsets: the range-pruned depth-first miner, its engines, and the baselines.

Every miner asks an evaluator for supports, expected supports and exact tails of candidate itemsets, so each runs on one
task's arrays (``local``, for tables of a checked size), on projections by first items (``prefix``) or on the whole cluster by
batches (``frontier``). ``mine`` chooses by counted sizes unless told otherwise.
"""

from __future__ import annotations

import itertools
import time
import tracemalloc
from collections import Counter
from dataclasses import dataclass, field, replace

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import bounds
from ..model import UncertainDB
from ..params import MiningParams
from ..sources import io
from ..store import cut
from . import stats
from .coverage import CoverSet, maximal_only

ENGINES = ("local", "prefix", "frontier")
#: Bytes of a row (rank, tid, p) in a task, and the most that one task may be given: a whole table, or one projection.
ROW_BYTES, LOCAL_BYTES, TASK_BYTES = 24, 256 << 20, 256 << 20
#: Projections that ``auto`` makes have at most this many times the rows of the table.
PROJECTED = 32
#: Dictionaries of items are broadcast up to this many rows.
DICTIONARY_ROWS = 200_000


class CandidateExplosion(RuntimeError):
    """The top-down baseline met more candidates than it may hold."""


@dataclass
class Node:
    """One looked-at itemset; figures that were not needed are None."""

    ranks: tuple[int, ...]
    decision: str
    sup: int | None = None
    esup: float | None = None
    tail: float | None = None
    psup: int | None = None

    @property
    def frequent(self) -> bool:
        return self.decision in ("COVERED", "FREQ_LB", "FREQ_EXACT")


@dataclass
class Search:
    """Nodes, covers and counters of one run."""

    lam: int
    params: MiningParams
    nodes: list[Node] = field(default_factory=list)
    covers: CoverSet = field(default_factory=CoverSet)
    maximal: list[tuple[int, ...]] = field(default_factory=list)
    counts: Counter = field(default_factory=Counter)
    open_peak: int = 0

    def note(self, node: Node) -> Node:
        """Counts a node and records it if the parameters say so (``keep_tree``)."""
        keep = self.params.keep_tree
        if keep == "visited" or keep == "frequent" and node.frequent:
            self.nodes.append(node)
        self.counts[node.decision] += 1
        self.counts["NODES"] += 1
        self.counts["FREQUENT"] += node.frequent
        return node

    def open(self, ranks: int) -> None:
        """Remembers the most ranks (of 8 bytes) that itemsets still to be looked at have held."""
        self.open_peak = max(self.open_peak, ranks)

    def model_bytes(self, evaluator) -> int:
        """Peak bytes of the search's model, the same in every run: arrays of the evaluator, recorded nodes (ranks and five figures),
        bitmaps of covers with their lists by item, and itemsets still to be looked at."""
        nodes = sum(8 * len(n.ranks) + 40 for n in self.nodes)
        covers = sum(8 * (-(-c.bit_length() // 64) + c.bit_count()) for c in self.covers.masks)
        return evaluator.peak + nodes + covers + 8 * self.open_peak

    def add(self, ranks: tuple[int, ...]) -> None:
        self.covers.add(ranks)
        self.maximal.append(ranks)

    def judge(self, evaluator, sets: list[tuple[int, ...]], parents: dict[tuple[int, ...], tuple[int, ...]] | None = None) -> list[Node]:
        """Count, range, and the exact tail of what is then undecided; with ``parents`` (supersets) derived from theirs where the evaluator can."""
        p = self.params
        out = [Node(s, bounds.decide_value(sup, esup, self.lam, p.tau, p.bounds), sup, esup) for s, (sup, esup) in zip(sets, evaluator.stats(sets), strict=True)]
        open_nodes = [n for n in out if n.decision == "UNDECIDED"]
        asked = [n.ranks for n in open_nodes]
        if parents is not None and hasattr(evaluator, "derived_tails"):
            got = evaluator.derived_tails(asked, [parents[s] for s in asked], self.lam, p.tau)
            self.counts.update("PMF_REUSED" if derived else "PMF_REBUILT" for _, _, derived in got)
            tails = [(tail, psup) for tail, psup, _ in got]
        else:
            tails = evaluator.tails(asked, self.lam, p.tau) if asked else []
        for n, (tail, psup) in zip(open_nodes, tails, strict=True):
            n.tail, n.psup, n.decision = tail, psup, "FREQ_EXACT" if tail > p.tau else "INFREQ_EXACT"
        return [self.note(n) for n in out]


def depth_first(evaluator, n_items: int, lam: int, params: MiningParams) -> Search:
    """Depth-first over items in rank order, subsets before supersets.

    A child inside a known maximal set is frequent without any work. If that cover also holds all that is still to come at this
    node, the loop ends. A leaf that no cover holds is maximal; supersets come first, so nothing is ever removed.
    """
    s = Search(lam, params)
    lazily = params.partners == "all"

    def shortcut(head: tuple[int, ...], rest: list[int]) -> bool:
        """Whether one cover holds the head and all that is still to come (``exact_suffix``: a cover of the last items in the order)."""
        if params.suffix_rule == "head_tail":
            return s.covers.covers((*head, *rest))
        whole = s.covers.mask((*head, rest[0]))
        return params.suffix_rule == "exact_suffix" and any(c & whole == whole and c == last(c.bit_count()) for c in s.covers.by_item.get((*head, rest[0])[0], ()))

    def last(size: int) -> int:
        return ((1 << size) - 1) << (n_items - size)

    def covered(ranks: tuple[int, ...]) -> int | None:
        return s.covers.cover_of(ranks) if params.use_cover else None

    def leaf(ranks: tuple[int, ...]) -> None:
        if ranks and not s.covers.covers(ranks):
            s.add(ranks)

    # A frame is (ranks, partners still to try, whether a frequent child was met, all siblings' nodes if judged together).
    def frame(ranks: tuple[int, ...], partners: list[int]) -> list:
        known: dict[int, Node] = {}
        if not lazily:
            open_sets = [(*ranks, r) for r in partners if covered((*ranks, r)) is None]
            known = {n.ranks[-1]: n for n in s.judge(evaluator, open_sets)}
            partners = [r for r in partners if r not in known or known[r].frequent]
        return [ranks, partners, 0, bool(partners) and not lazily, known]

    stack = [frame((), list(range(n_items)))]
    held = n_items
    while stack:
        top = stack[-1]
        ranks, partners, at, child, known = top
        if at == len(partners):
            if not child:
                leaf(ranks)
            stack.pop()
            held -= len(ranks) + len(partners)
            continue
        r = partners[at]
        top[2] += 1
        here, rest = (*ranks, r), partners[at + 1 :]
        cover = covered(here)
        if cover is not None:
            top[3] = True
            if r not in known:
                s.note(Node(here, "COVERED"))
            if shortcut(ranks, partners[at:]):
                s.counts["SUFFIX_BREAK"] += 1
                top[2] = len(partners)
                continue
        elif r not in known:
            if not s.judge(evaluator, [here])[0].frequent:
                continue
            top[3] = True
        if lazily or rest:
            stack.append(frame(here, rest))
            held += len(here) + len(stack[-1][1])
            s.open(held)
        else:
            leaf(here)
    return s


def frontier(evaluator, n_items: int, lam: int, params: MiningParams, state=None) -> Search:
    """The same search by batches of up to ``params.batch`` candidates for each scan, taken in depth-first order.

    Covers found in one batch prune later ones. The visiting order is lost within a batch, so maximal sets are sifted at the end.
    With ``state`` (``load()``, ``save(kept, fresh, leaves)``: how many open nodes stay, and what a batch adds) every batch's outcome is
    stored and a search that was stopped goes on from there; its nodes and counters are then those since the resumption. The suffix
    rule ``exact_suffix`` asks for a cover of the last items in the order, as the depth-first search does; both need no look at the data.
    """
    suffixes = params.suffix_rule == "exact_suffix"
    s = Search(lam, params)
    pending: list[tuple[tuple[int, ...], list[int]]] = [((), list(range(n_items)))]
    leaves: list[tuple[int, ...]] = []
    stored = state.load() if state is not None else None
    if stored is not None:
        pending, leaves = stored
        for x in leaves:
            if not s.covers.covers(x):
                s.covers.add(x)
    while pending:
        batch: list[tuple[tuple[int, ...], list[int], list[tuple[int, ...]]]] = []
        size = 0
        while pending and size < params.batch:
            ranks, partners = pending.pop()
            whole = (*ranks, *partners)
            if ranks and params.use_cover and params.suffix_rule != "off" and whole:
                tail_only = suffixes and whole != tuple(range(whole[0], n_items))
                if not tail_only and s.covers.covers(whole):
                    s.counts["SUFFIX_BREAK"] += 1
                    continue
            inside = {r for r in partners if params.use_cover and s.covers.covers((*ranks, r))}
            for r in partners:
                if r in inside:
                    s.note(Node((*ranks, r), "COVERED"))
            batch.append((ranks, partners, inside))
            size += len(partners) - len(inside)
        s.open(sum(len(x) + len(y) for x, y in pending) + sum(len(x) + len(y) for x, y, _ in batch))
        judged = {n.ranks: n for n in s.judge(evaluator, [(*ranks, r) for ranks, partners, inside in batch for r in partners if r not in inside])}
        fresh: list[tuple[tuple[int, ...], list[int]]] = []
        before = len(pending), len(leaves)
        for ranks, partners, inside in batch:
            good = [r for r in partners if r in inside or judged[(*ranks, r)].frequent]
            if not good and ranks:
                leaves.append(ranks)
                if not s.covers.covers(ranks):
                    s.covers.add(ranks)
            fresh += [((*ranks, good[k]), good[k + 1 :]) for k in range(len(good) - 1, -1, -1)]
        pending += fresh
        if state is not None:
            state.save(before[0], fresh, leaves[before[1] :])
    masks = sorted({CoverSet.mask(x): x for x in leaves}.items(), key=lambda x: -x[0].bit_count())
    s.covers = CoverSet()
    for _, ranks in masks:
        if not s.covers.covers(ranks):
            s.add(ranks)
    return s


def levelwise(evaluator, n_items: int, lam: int, params: MiningParams) -> Search:
    """Enumerates all frequent itemsets by size and filters the maximal ones: the older baseline (``bounds='upper'``) and, without bounds, the intuitive one."""
    s = Search(lam, params)
    level = [n.ranks for n in s.judge(evaluator, [(r,) for r in range(n_items)]) if n.frequent]
    found = list(level)
    while level:
        have, grown = set(level), []
        for _, group in itertools.groupby(level, key=lambda x: x[:-1]):
            for a, b in itertools.combinations(list(group), 2):
                c = (*a, b[-1])
                if all(c[:i] + c[i + 1 :] in have for i in range(len(c) - 2)):
                    grown.append(c)
        s.open(sum(map(len, found)) + sum(map(len, grown)))
        level = [n.ranks for n in s.judge(evaluator, grown) if n.frequent]
        found += level
    for ranks in sorted(found, key=lambda x: (-len(x), x)):
        if not s.covers.covers(ranks):
            s.add(ranks)
    return s


def top_down(evaluator, n_items: int, lam: int, params: MiningParams) -> Search:
    """From the set of all frequent items to its subsets: a frequent set closes its sub-lattice, an infrequent one spawns its subsets, each
    through one parent only. In one task, a subset's distribution is derived from its parent's if few factors differ (all are shared in
    the tuple model). Exponential in the number of frequent items: more than ``max_candidates`` raises CandidateExplosion."""
    s = Search(lam, params)
    items = [n.ranks[0] for n in s.judge(evaluator, [(r,) for r in range(n_items)]) if n.frequent]
    level = [(tuple(items), -1)] if items else []
    parents: dict[tuple[int, ...], tuple[int, ...]] = {x: x for x, _ in level}
    seen = 0
    while level:
        seen += len(level)
        if seen > params.max_candidates:
            raise CandidateExplosion(f"{seen} candidates from {len(items)} frequent items")
        s.open(sum(len(x) + 1 for x, _ in level) + sum(map(len, parents)))
        open_sets = [(x, last) for x, last in level if not s.covers.covers(x)]
        for x, _ in level:
            if s.covers.covers(x):
                s.note(Node(x, "COVERED"))
        level, above, parents = [], parents, {}
        for node, (x, last) in zip(s.judge(evaluator, [x for x, _ in open_sets], above), open_sets, strict=True):
            if node.frequent:
                s.add(x)
            elif len(x) > 1:
                spawned = [(x[:i] + x[i + 1 :], i) for i in range(last if last > 0 else 0, len(x))]
                parents |= {y: x for y, _ in spawned}
                level += spawned
    return s


def brute_force(evaluator, n_items: int, lam: int, params: MiningParams) -> Search:
    """All subsets of at most 16 items, by exact tails."""
    if n_items > 16:
        raise CandidateExplosion(f"{n_items} items")
    s = Search(lam, params)
    sets = [c for k in range(1, n_items + 1) for c in itertools.combinations(range(n_items), k)]
    for x, (sup, esup), (tail, psup) in zip(sets, evaluator.stats(sets), evaluator.tails(sets, lam, params.tau), strict=True):
        s.note(Node(x, "FREQ_EXACT" if tail > params.tau else "INFREQ_EXACT", sup, esup, tail, psup))
    for n in sorted((n for n in s.nodes if n.frequent), key=lambda n: (-len(n.ranks), n.ranks)):
        if not s.covers.covers(n.ranks):
            s.add(n.ranks)
    return s


ALGORITHMS = {"depth_first": depth_first, "frontier": frontier, "levelwise": levelwise, "top_down": top_down, "brute_force": brute_force}


# --- items ------------------------------------------------------------------------------------------------------------


def rank_items(udb: UncertainDB, params: MiningParams, lam: int | None = None, prune: bool = True) -> DataFrame:
    """(item, sup, esup, rank): items in search order, without those that cannot be frequent.

    Only the aggregate of one row an item is ordered. Ties go by label; sums are rounded first, because their order may differ.
    """
    rows = stats.item_stats(udb).select("item", "sup", F.round("esup", 9).alias("esup"))
    if prune and lam is not None:
        lo = bounds.thresholds(lam, params.tau)[0]
        rows = rows.where((F.col("sup") >= lam) & ((F.col("esup") > lo) if params.bounds in ("both", "upper") else F.lit(True)))
    by = params.order_by
    if by == "psup":
        cands = rows.select(F.row_number().over(Window.orderBy("item")).alias("cand_id"), F.array("item").alias("itemset"), "item", "sup", "esup")
        rows = cands.join(stats.prob_support(udb, cands.select("cand_id", "itemset"), params.tau), "itemset").select("item", "sup", "esup", "psup")
    keys = {"esup": ["esup", "item"], "sup": ["sup", "item"], "psup": ["psup", "item"], "esup_desc": [F.desc("esup"), F.col("item")], "label": ["item"]}[by]
    return rows.withColumn("rank", F.row_number().over(Window.orderBy(*keys)) - 1)


# --- results ----------------------------------------------------------------------------------------------------------

NODE_SCHEMA = "kind string, ranks array<int>, decision string, sup long, esup double, tail double, psup long, counter string, value double"


@dataclass
class MiningResult:
    """``mpfi`` (itemset, size), ``tree`` (the looked-at nodes), ``metrics`` (counter, value)."""

    mpfi: DataFrame
    tree: DataFrame
    metrics: DataFrame


def _rows(search: Search, evaluator, seconds: float, allocated: float | None = None) -> pd.DataFrame:
    nodes, counts = search.nodes, search.counts
    figures = {
        "nodes": counts["NODES"], "maximal": len(search.maximal), "frequent_nodes": counts["FREQUENT"], "exact_calls": counts["FREQ_EXACT"] + counts["INFREQ_EXACT"],
        "wall_s": seconds, "model_bytes": search.model_bytes(evaluator), **({} if allocated is None else {"peak_alloc_mb": allocated / (1 << 20)}),
        **{f"settled_{k}": counts[k] for k in bounds.CODES if k != "UNDECIDED"}, **{k.lower(): counts[k] for k in ("PMF_REUSED", "PMF_REBUILT") if k in counts},
    }
    rows = [("mpfi", list(m), None, None, None, None, None, None, None) for m in search.maximal]
    rows += [("node", list(n.ranks), n.decision, n.sup, n.esup, n.tail, n.psup, None, None) for n in nodes]
    rows += [("metric", None, None, None, None, None, None, k, float(v)) for k, v in figures.items()]
    return pd.DataFrame(rows, columns=[c.split()[0] for c in NODE_SCHEMA.split(", ")]).astype({"sup": "Int64", "psup": "Int64", "esup": float, "tail": float, "value": float})


def _small(items: DataFrame) -> DataFrame:
    return F.broadcast(items) if items.limit(DICTIONARY_ROWS + 1).count() <= DICTIONARY_ROWS else items


def _named(raw: DataFrame, dictionary: DataFrame, tau: float) -> MiningResult:
    """Ranks as labels, by a join with the dictionary (item, rank), so the plan does not grow with the number of items."""
    sets = raw.where("kind <> 'metric'").select("kind", "ranks", "decision", "sup", "esup", "tail", "psup")
    names = sets.select("ranks").distinct().select("ranks", F.explode("ranks").alias("rank")).join(dictionary, "rank")
    last = F.max_by("item", F.when(F.col("rank") == F.element_at("ranks", -1), 1).otherwise(0))
    names = names.groupBy("ranks").agg(F.sort_array(F.collect_list("item")).alias("itemset"), last.alias("last_item"))
    named = sets.join(names, "ranks")
    mpfi = named.where("kind = 'mpfi'").select("itemset", F.size("ranks").alias("size"))
    tree = named.where("kind = 'node'").select(
        "itemset", F.size("ranks").alias("depth"), F.array_remove("itemset", F.col("last_item")).alias("parent"), "last_item", "sup", "esup", "tail", "psup",
        bounds.lower("esup", tau).alias("lb"), bounds.upper("esup", tau).alias("ub"), "decision",
    )
    return MiningResult(mpfi, tree, raw.where("kind = 'metric'").groupBy("counter").agg(F.sum("value").alias("value")))


def _local_miner(n_items: int, lam: int, params: MiningParams, algorithm: str, tuple_model: bool, memory: bool):
    def mine(frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values(["rank", "tid"])
        vertical = {int(r): (g["tid"].to_numpy(), g["p"].to_numpy()) for r, g in frame.groupby("rank")}
        for r in range(n_items):
            vertical.setdefault(r, (np.zeros(0, np.int64), np.zeros(0)))
        if memory:
            tracemalloc.start()
        began = time.perf_counter()
        try:
            ev = stats.LocalEvaluator(vertical, tuple_model, exact=params.exact)
            search = ALGORITHMS[algorithm](ev, n_items, lam, params)
            return _rows(search, ev, time.perf_counter() - began, tracemalloc.get_traced_memory()[1] if memory else None)
        finally:
            if memory:
                tracemalloc.stop()

    return mine


def _prefix_miner(lam: int, params: MiningParams):
    """Maximal sets among those whose lowest ranks are the group's head, from the projection on it. A head of one item may be alone (its
    larger sets are in groups of two)."""

    def mine(frame: pd.DataFrame) -> pd.DataFrame:
        began = time.perf_counter()
        first, second = int(frame["first_rank"].iloc[0]), int(frame["second_rank"].iloc[0])
        own = {int(r): (g["tid"].to_numpy(), g["p"].to_numpy()) for r, g in frame.sort_values(["rank", "tid"]).groupby("rank")}
        order = sorted(own)
        ev = stats.LocalEvaluator({i: own[r] for i, r in enumerate(order)}, exact=params.exact)
        search = Search(lam, params)
        head = (0,) if second < 0 else (0, 1)
        assert order[: len(head)] == [first, second][: len(head)]
        if search.judge(ev, [head])[0].frequent:
            if second == ALONE:
                search.add(head)
            else:
                inner = depth_first(_Headed(ev, len(head)), len(order) - len(head), lam, params)
                whole = lambda ranks: (*head, *(r + len(head) for r in ranks))
                for n in inner.nodes:
                    search.nodes.append(Node(whole(n.ranks), n.decision, n.sup, n.esup, n.tail, n.psup))
                search.counts.update(inner.counts)
                search.open(inner.open_peak)
                for m in inner.maximal or [()]:
                    search.add(whole(m))
        out = _rows(search, ev, time.perf_counter() - began)
        out["ranks"] = [None if r is None else [order[i] for i in r] for r in out["ranks"]]
        return out

    return mine


class _Headed:
    """An evaluator of the sets that hold the first ``k`` ranks, addressed by the others."""

    def __init__(self, ev: stats.LocalEvaluator, k: int) -> None:
        self.ev, self.head = ev, tuple(range(k))

    def _whole(self, sets):
        return [(*self.head, *(r + len(self.head) for r in s)) for s in sets]

    def stats(self, sets):
        return self.ev.stats(self._whole(sets))

    def tails(self, sets, lam, tau):
        return self.ev.tails(self._whole(sets), lam, tau)


#: ``second_rank`` of a projection on one item: whole, or of the item alone.
WHOLE, ALONE = -2, -1


def _projections(ranked: DataFrame, task_bytes: int) -> DataFrame:
    """(first_rank, second_rank, tid, rank, p): each transaction's items from each of its items on. A first item whose projection would be larger
    than a task may hold is split by the second item."""
    heads = ranked.groupBy("tid").agg(F.sort_array(F.collect_list(F.struct("rank", "p"))).alias("items"))
    heads = heads.select("tid", F.posexplode(F.col("items.rank")).alias("i", "first_rank"), "items").withColumn("items", F.slice("items", F.col("i") + 1, F.size("items"))).drop("i")
    sizes = heads.groupBy("first_rank").agg(F.sum(F.size("items")).alias("rows"))
    heavy = cut(sizes.where(F.col("rows") * ROW_BYTES > task_bytes).select("first_rank"))
    row = lambda df, second: df.select("first_rank", second.cast("int").alias("second_rank"), "tid", F.explode("items").alias("x")).select("first_rank", "second_rank", "tid", "x.rank", "x.p")
    whole = heads.join(_small(heavy), "first_rank", "left_anti")
    large = heads.join(_small(heavy), "first_rank", "left_semi")
    head = F.element_at("items", 1)
    pairs = large.select("first_rank", "tid", head.alias("head"), F.posexplode(F.slice("items", 2, F.size("items"))).alias("i", "next"), "items")
    pairs = pairs.withColumn("items", F.concat(F.array("head"), F.slice("items", F.col("i") + 2, F.size("items"))))
    alone = large.withColumn("items", F.array(head))
    return row(whole, F.lit(WHOLE)).unionByName(row(alone, F.lit(ALONE))).unionByName(row(pairs, F.col("next.rank")))


def choose_engine(rows: int, most: int, n: int, local_bytes: int = LOCAL_BYTES, task_bytes: int = TASK_BYTES) -> str:
    """``local`` if all ``rows`` fit in a task, ``prefix`` if the projection on the most frequent item (``most`` transactions of rows / n items in
    the mean) does, which is then split by pairs of items where it is larger, else ``frontier``."""
    if rows * ROW_BYTES <= local_bytes:
        return "local"
    return "prefix" if most * (rows / max(1, n)) * ROW_BYTES <= task_bytes else "frontier"


def mine(udb: UncertainDB, params: MiningParams, engine: str = "auto", algorithm: str = "depth_first", tuple_model: bool = False, state_path: str | None = None, measure_memory: bool = False, local_bytes: int = LOCAL_BYTES, task_bytes: int = TASK_BYTES) -> MiningResult:
    """Maximal probabilistic frequent itemsets of ``udb``.

    ``auto`` chooses an engine by the counted size of the table after the first pruning. ``local`` sends the ranked long table to one task and
    raises for one of more than ``local_bytes``. ``prefix`` mines the projection on each first item in its own task, on pairs of items where the first
    one's is larger than ``task_bytes``. ``frontier`` keeps the data dealt by tid and sends candidates to them; only covers, open nodes and sums of a
    batch reach the driver (and recorded nodes: see ``keep_tree``); with ``state_path`` (a shared folder) it stores each batch's outcome and
    resumes from the last one. The table is read once. ``measure_memory``: a local run reports the most bytes that it had allocated.
    """
    if state_path is not None and (engine, algorithm) != ("frontier", "depth_first"):
        raise ValueError("only the frontier engine's depth-first search stores its state")
    if engine not in ("auto", *ENGINES) or algorithm not in ALGORITHMS:
        raise ValueError("unknown engine or algorithm")
    if engine == "prefix" and (algorithm != "depth_first" or tuple_model) or tuple_model and engine == "frontier":
        raise ValueError("projections are mined depth-first, and the tuple model in one task")
    spark = udb.df.sparkSession
    held = udb.df.storageLevel.useMemory
    table = udb.df if held else udb.df.persist()
    try:
        n = UncertainDB(table, udb._n).n
        lam = params.resolve(n).min_sup
        items = cut(rank_items(UncertainDB(table, n), params, lam, prune=algorithm != "brute_force"))
        n_items, rows, most = items.agg(F.count("*"), F.coalesce(F.sum("sup"), F.lit(0)), F.coalesce(F.max("sup"), F.lit(0))).first()
        chosen = engine == "auto"
        if chosen:
            engine = choose_engine(rows, most, n, local_bytes, task_bytes)
            if engine == "prefix" and algorithm != "depth_first":
                engine = "frontier"
        if (engine == "local" or tuple_model) and rows * ROW_BYTES > local_bytes:
            raise ValueError(f"{rows} rows are too many for one task")
        dictionary = items.select("item", "rank")
        ranked = table.join(_small(dictionary), "item").select("tid", "rank", "p")
        if chosen and engine == "prefix":  # the projections of a transaction of l items have l (l + 1) / 2 rows
            length = F.col("count")
            projected = ranked.groupBy("tid").count().agg(F.sum(length * (length + 1) / 2)).first()[0] or 0
            engine = "prefix" if projected <= PROJECTED * rows else "frontier"
        if engine == "local":
            raw = ranked.groupBy(F.lit(0).alias("g")).applyInPandas(_local_miner(n_items, lam, params, algorithm, tuple_model, measure_memory), NODE_SCHEMA)
        elif engine == "prefix":
            raw = _projections(ranked, task_bytes).groupBy("first_rank", "second_rank").applyInPandas(_prefix_miner(lam, params), NODE_SCHEMA)
        else:
            ev = stats.ClusterEvaluator(ranked)
            began = time.perf_counter()
            try:
                if algorithm == "depth_first":
                    state = None if state_path is None else io.SearchState(spark, state_path, f"{n} {lam} {params} {n_items} {rows}")
                    search = frontier(ev, n_items, lam, params, state)
                else:
                    search = ALGORITHMS[algorithm](ev, n_items, lam, params)
            finally:
                ev.close()
            frame = _rows(search, ev, time.perf_counter() - began).astype(object)
            raw = spark.createDataFrame(list(frame.where(frame.notna(), None).itertuples(index=False, name=None)), NODE_SCHEMA)
        raw = cut(raw)
    finally:
        if not held:
            table.unpersist()
    out = _named(raw, _small(dictionary), params.tau)
    if engine == "prefix":
        out.mpfi = maximal_only(out.mpfi)
    if params.keep_tree == "full":
        out.tree = mine(UncertainDB(udb.df, n), replace(params, keep_tree="frequent"), "frontier" if engine == "prefix" else engine, "levelwise", tuple_model, local_bytes=local_bytes, task_bytes=task_bytes).tree
    return out


def frequent(udb: UncertainDB, params: MiningParams, engine: str = "auto") -> DataFrame:
    """(itemset, sup, esup, lb, ub, psup, decision): all probabilistic frequent itemsets."""
    tree = mine(udb, replace(params, keep_tree="frequent"), engine, "levelwise").tree
    return tree.select("itemset", "sup", "esup", "lb", "ub", "psup", "decision")


def expected_frequent(udb: UncertainDB, min_esup: float, max_size: int | None = None) -> DataFrame:
    """(itemset, sup, esup) with expected support of at least ``min_esup``: level by level until one is empty, each one join and one
    aggregation with HAVING. Only a caller that names ``max_size`` gets no larger itemsets. Each level is written to the shared folder, which
    cuts the lineage."""
    frequent_items = stats.item_stats(udb).where(F.col("esup") >= min_esup)
    base = cut(udb.df.join(frequent_items.select("item"), "item", "left_semi"))
    level = base.select("tid", F.array("item").alias("itemset"), "p")
    out = None
    for _ in itertools.count() if max_size is None else range(max_size):
        kept = cut(level.groupBy("itemset").agg(F.count("*").alias("sup"), F.sum("p").alias("esup")).where(F.col("esup") >= min_esup))
        out = kept if out is None else out.unionByName(kept)
        if not kept.limit(1).count():
            break
        alive = level.join(kept.select("itemset"), "itemset", "left_semi")
        longer = alive.join(base.select("tid", "item", F.col("p").alias("q")), "tid").where(F.col("item") > F.element_at("itemset", -1))
        level = cut(longer.select("tid", F.array_append("itemset", F.col("item")).alias("itemset"), (F.col("p") * F.col("q")).alias("p")))
    return out


def maximal_expected(udb: UncertainDB, min_esup: float) -> DataFrame:
    return maximal_only(expected_frequent(udb, min_esup))
