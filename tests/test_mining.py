"""Worked examples, exact baselines, invariants and plans of the mining operators."""

import datetime as dt
import itertools
import random
import time

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import Window
from pyspark.sql import functions as F
from umine import queries
from umine.functions import bounds, pmf
from umine.model import UncertainDB
from umine.operators import coverage, metrics, miners, stats
from umine.params import MiningParams
from umine.plans import planner
from umine.sources import io, workloads
from umine.streaming import windows

PS = st.lists(st.sampled_from([0.05, 0.1, 0.3, 0.5, 0.8, 0.9, 1.0]), max_size=60)
TAUS = (1e-5, 1e-3, 0.1, 0.5, 0.9, 0.99)


def found(result):
    return {"".join(r.itemset) for r in result.mpfi.collect()}


def local(rows, lam, tau, algorithm, **kw):
    """Miner on plain Python rows, by labels."""
    items = sorted({i for _, i, _ in rows}, key=lambda i: (sum(p for _, j, p in rows if j == i), i))
    vertical = {}
    for k, i in enumerate(items):
        own = sorted((t, p) for t, j, p in rows if j == i)
        vertical[k] = np.array([t for t, _ in own], np.int64), np.array([p for _, p in own])
    s = miners.ALGORITHMS[algorithm](stats.LocalEvaluator(vertical), len(items), lam, MiningParams(min_sup=lam, tau=tau, **kw))
    return {"".join(sorted(items[r] for r in m)) for m in s.maximal}, s


# --- distributions ----------------------------------------------------------------------------------------------------


@settings(deadline=None, max_examples=60)
@given(PS, st.integers(0, 61))
def test_exact_methods_agree(ps, lam):
    ps = np.array(ps)
    d = pmf.dp(ps)
    assert np.isclose(d.sum(), 1) and np.isclose(d @ np.arange(len(d)), ps.sum()) and np.isclose(d @ np.arange(len(d)) ** 2 - ps.sum() ** 2, (ps * (1 - ps)).sum(), atol=1e-7)
    assert np.allclose(pmf.tree(ps, leaf=4, fft_min=8), d, atol=1e-12)
    values, counts = np.unique(ps, return_counts=True)
    want = pmf.tail(d, lam)
    assert np.isclose(pmf.tail_dp(ps, lam), want, atol=1e-9) and np.isclose(pmf.charfn_tail(values, counts, lam), want, atol=1e-9)
    o, w, lost = pmf.windowed(ps, 1e-9, leaf=4)
    assert lost < 1e-7 and np.allclose(w, d[o : o + len(w)], atol=1e-7)


@settings(deadline=None, max_examples=100)
@given(PS, st.sampled_from(TAUS))
def test_range_holds_the_probabilistic_support(ps, tau):
    e = sum(ps)
    assert bounds.lower_value(e, tau) <= pmf.psup(pmf.tree(np.array(ps)), tau) < bounds.upper_value(e, tau)


@pytest.mark.parametrize("tau", TAUS)
def test_thresholds_are_the_solved_range(tau):
    for lam in (1, 3, 50, 4000):
        lo, hi = bounds.thresholds(lam, tau)
        for e in np.linspace(0, 3 * lam + 30, 301):
            if abs(e - lo) > 1e-6:
                assert (bounds.upper_value(e, tau) <= lam) == (e <= lo)
            if abs(e - hi) > 1e-6:
                assert (bounds.lower_value(e, tau) >= lam) == (e >= hi)


def test_distribution_update_divides_factors_out():
    rng = np.random.default_rng(3)
    a, b, c = rng.uniform(0.05, 0.95, 40), rng.uniform(0.05, 0.95, 12), rng.uniform(0.05, 0.95, 9)
    got = pmf.update(pmf.tree(np.concatenate((a, b))), b, c)
    assert np.allclose(got, pmf.tree(np.concatenate((a, c))), atol=1e-9)


# --- worked examples --------------------------------------------------------------------------------------------------

MONITOR = [(1, "P", 0.6), (1, "T", 0.4), (1, "Y", 1.0), (2, "P", 0.5), (2, "T", 0.8)]
MONITOR_ANSWERS = {(1, 0.1): {"PTY"}, (1, 0.5): {"PT", "PY"}, (1, 0.9): {"Y"}, (2, 0.1): {"P", "T"}, (2, 0.5): set(), (2, 0.9): set()}
EXAMPLE_ANSWERS = {(1, 0.1): "ABCDE", (2, 0.1): "ABCE ABDE ACDE BCDE", (2, 0.5): "A BC BE CD CE DE", (2, 0.9): "B C D E", (3, 0.1): "AD BCE CDE", (3, 0.5): "B C D E", (4, 0.1): "C D E", (4, 0.5): ""}


@pytest.mark.parametrize("algorithm", sorted(miners.ALGORITHMS))
def test_worked_examples(algorithm):
    for (lam, tau), want in MONITOR_ANSWERS.items():
        assert local(MONITOR, lam, tau, algorithm)[0] == want
    for (lam, tau), want in EXAMPLE_ANSWERS.items():
        assert local(queries.EXAMPLE, lam, tau, algorithm)[0] == set(want.split())


def test_worked_figures(spark):
    udb = queries.example(spark)
    rows = {"".join(r.itemset): r for r in miners.mine(udb, MiningParams(min_sup=3), "local", "brute_force").tree.collect()}
    assert (rows["A"].sup, round(rows["A"].esup, 6), rows["A"].psup) == (3, 1.9, 3)
    assert sum(r.decision == "FREQ_EXACT" for r in rows.values()) == 13
    assert round(bounds.lower_value(rows["A"].esup, 0.1), 1) == 1.3 and bounds.decide_value(3, 1.9, 1, 0.1) == "FREQ_LB"
    assert round(bounds.upper_value(rows["AB"].esup, 0.1), 1) == 4.7 and bounds.decide_value(6, 1.06, 5, 0.1) == "INFREQ_UB"


def test_search_counters_of_the_example():
    _, s = local(queries.EXAMPLE, 3, 0.1, "depth_first", partners="all")
    c = s.counts
    assert (len(s.nodes), c["INFREQ_COUNT"], c["FREQ_EXACT"] + c["INFREQ_EXACT"], c["INFREQ_EXACT"], c["COVERED"], c["SUFFIX_BREAK"]) == (17, 5, 8, 1, 4, 2)
    _, off = local(queries.EXAMPLE, 3, 0.1, "depth_first", partners="all", suffix_rule="off")
    assert (len(off.nodes), off.counts["COVERED"]) == (19, 6)
    _, plain = local(queries.EXAMPLE, 3, 0.1, "depth_first", partners="all", suffix_rule="off", use_cover=False)
    assert plain.counts["FREQ_EXACT"] + plain.counts["INFREQ_EXACT"] == 14


def test_every_miner_and_switch_on_random_tables():
    rng = random.Random(8)
    for _ in range(120):
        items, n = rng.randint(1, 6), rng.randint(1, 14)
        rows = [(t, "ABCDEFG"[i], rng.choice([1.0, 0.9, *(k / 10 for k in range(1, 10))])) for t in range(n) for i in range(items) if rng.random() < rng.choice([0.4, 0.7, 1])]
        lam, tau = rng.randint(1, max(1, n // 2)), rng.choice([0.001, 0.1, 0.5, 0.9])
        want, brute = local(rows, lam, tau, "brute_force")
        for algorithm in ("levelwise", "top_down", "frontier"):
            assert local(rows, lam, tau, algorithm, bounds=rng.choice(["both", "upper", "none"]), batch=rng.choice([1, 3, 100]))[0] == want
        for b, cover, rule, partners in itertools.product(("both", "none", "upper", "lower"), (True, False), ("exact_suffix", "head_tail", "off"), ("siblings", "all")):
            got, s = local(rows, lam, tau, "depth_first", bounds=b, use_cover=cover, suffix_rule=rule, partners=partners)
            assert got == want
            assert all(not (set(a) < set(c)) for a in got for c in got)
        frequent = {n.ranks for n in brute.nodes if n.frequent}
        assert all(sub in frequent for f in frequent for sub in itertools.combinations(f, len(f) - 1) if sub)


def test_top_down_derives_distributions_of_subsets():
    rng = np.random.default_rng(5)
    n, items, lam = 3000, 4, 1200
    vertical = {r: (np.sort(rng.choice(n, 2400, replace=False)), np.ones(2400)) for r in range(items)}
    for r, share in ((0, 0.002), (1, 0.5)):
        p = np.where(rng.random(2400) < share, rng.uniform(0.1, 0.95, 2400), 1.0)
        vertical[r] = vertical[r][0], p
    for tuple_model in (False, True):
        if tuple_model:
            chance = rng.uniform(0.05, 1, n)
            vertical = {r: (t, chance[t]) for r, (t, _) in vertical.items()}
        ev = stats.LocalEvaluator(vertical, tuple_model)
        params = MiningParams(min_sup=lam, tau=0.3, bounds="none")
        s = miners.top_down(ev, items, lam, params)
        plain = miners.levelwise(stats.LocalEvaluator(vertical, tuple_model), items, lam, params)
        assert sorted(s.maximal) == sorted(plain.maximal)
        exact = {x.ranks: (x.tail, x.psup) for x in s.nodes if x.tail is not None}
        for ranks, (tail, psup) in exact.items():
            (again, count), = stats.LocalEvaluator(vertical, tuple_model).tails([ranks], lam, 0.3)
            assert abs(tail - again) < 1e-9 and psup == count
        larger, smaller = (0, 1, 2), (1, 2)
        ev.kept = {}
        assert not ev.derived_tails([larger], [larger], lam, 0.3)[0][2]
        (tail, psup, derived), = ev.derived_tails([smaller], [larger], lam, 0.3)
        assert derived and abs(tail - ev.tails([smaller], lam, 0.3)[0][0]) < 1e-9 and psup == ev.tails([smaller], lam, 0.3)[0][1]
    ev = stats.LocalEvaluator(vertical, True, keep=0)  # nothing retained: all computed anew
    ev.derived_tails([larger], [larger], lam, 0.3)
    assert not ev.derived_tails([smaller], [larger], lam, 0.3)[0][2]


def test_top_down_guard():
    rows = [(t, f"i{i:02d}", 0.9) for t in range(6) for i in range(14) if (t + i) % 3]
    with pytest.raises(miners.CandidateExplosion):
        local(rows, 2, 0.1, "top_down", max_candidates=500)


# --- engines on tables ------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("engine", miners.ENGINES)
def test_engines_agree(spark, data, engine):
    udb = workloads.embed_dims(spark, data, 7)
    p = MiningParams(min_sup_rel=0.13, tau=0.1)
    assert found(miners.mine(udb, p, engine)) == found(miners.mine(udb, p, "local", "brute_force"))


def test_frontier_resumes_from_its_last_batch(spark, data, tmp_path, monkeypatch):
    udb = workloads.embed_dims(spark, data, 7)
    p = MiningParams(min_sup_rel=0.13, tau=0.1, batch=8)
    path, whole, save = f"{tmp_path}/state", miners.mine(udb, p, "frontier"), io.SearchState.save

    def stops(state, *outcome):
        save(state, *outcome)
        if state.step == 3:
            raise RuntimeError("lost")

    monkeypatch.setattr(io.SearchState, "save", stops)
    with pytest.raises(RuntimeError, match="lost"):
        miners.mine(udb, p, "frontier", state_path=path)
    monkeypatch.setattr(io.SearchState, "save", save)
    resumed = miners.mine(udb, p, "frontier", state_path=path)
    assert found(resumed) == found(whole)
    nodes = lambda r: {x.counter: x.value for x in r.metrics.collect()}["nodes"]
    assert nodes(resumed) < nodes(whole)
    with pytest.raises(ValueError, match="another search"):
        miners.mine(udb, MiningParams(min_sup_rel=0.2, tau=0.1), "frontier", state_path=path)
    with pytest.raises(ValueError, match="stores its state"):
        miners.mine(udb, p, "local", state_path=path)


def test_exact_data_is_classical(spark, data):
    from pyspark.ml.fpm import FPGrowth

    udb = UncertainDB(workloads.basket_type(spark, data).df.withColumn("p", F.lit(1.0)))
    baskets = udb.df.groupBy("tid").agg(F.collect_list("item").alias("items"))
    share = 0.1
    classical = FPGrowth(itemsCol="items", minSupport=share).fit(baskets).freqItemsets.select(F.array_sort("items").alias("itemset"))
    want = {"".join(r.itemset) for r in coverage.maximal_only(classical).collect()}
    assert found(miners.mine(udb, MiningParams(min_sup_rel=share, tau=0.4))) == want


def test_edges(spark):
    empty = spark.createDataFrame([], "tid long, item string, p double")
    for engine in miners.ENGINES:
        assert not found(miners.mine(UncertainDB(empty), MiningParams(min_sup_rel=0.5), engine))
    one = UncertainDB.from_long(spark.createDataFrame([(1, "a", 0.9), (1, "b", None), (1, "c", 0.0), (1, "a", 0.5), (None, "a", 0.5), (1, None, 0.5)], "tid long, item string, p double"))
    assert [tuple(r) for r in one.df.collect()] == [(1, "a", 0.9)]
    assert found(miners.mine(one, MiningParams(min_sup=1))) == {"a"} and not found(miners.mine(one, MiningParams(min_sup=2)))
    bad = spark.createDataFrame([(1, "a", 1.5)], "tid long, item string, p double")
    with pytest.raises(Exception, match="out of range"):
        UncertainDB.from_long(bad).df.collect()
    assert UncertainDB.from_long(bad, mode="clip").df.first().p == 1.0
    both = spark.createDataFrame([(1, "a", 0.5), (1, "a", 0.5), (2, "a", 1.0), (2, "a", 0.5)], "tid long, item string, p double")
    assert sorted(r.p for r in UncertainDB.from_long(both, combine="noisy_or").df.collect()) == [0.75, 1.0]
    seen = spark.createDataFrame([(1, "a", 0.5, 2), (1, "a", 0.9, 1), (1, "a", 0.4, 2)], "tid long, item string, p double, at int")
    assert UncertainDB.from_long(seen, combine="last", order_by="at").df.first().p == 0.5
    with pytest.raises(ValueError, match="order_by"):
        UncertainDB.from_long(seen, combine="last")
    for kw in ({"tau": 0.0, "min_sup": 1}, {"tau": 1.0, "min_sup": 1}, {"min_sup": 0}, {}, {"min_sup": 1, "min_sup_rel": 0.5}, {"min_sup": 1, "bounds": "x"}):
        with pytest.raises(ValueError):
            MiningParams(**kw)


def test_staged_plan_and_engine_choice(spark, data):
    udb = workloads.supp_type(spark, data)
    cands = queries._all_sets(udb, spark)
    got = planner.staged_frequent(udb, cands, MiningParams(min_sup_rel=0.3))
    frequent = {"|".join(r.itemset) for r in got.where("decision in ('FREQ_LB', 'FREQ_EXACT')").collect()}
    assert frequent == {"|".join(r.itemset) for r in miners.frequent(udb, MiningParams(min_sup_rel=0.3)).collect()}
    p = MiningParams(min_sup_rel=0.3)
    assert planner.choose_engine(udb, p) == "local" and planner.choose_engine(udb, p, 0) == "prefix" and planner.choose_engine(udb, p, 0, 0) == "frontier"


def test_a_table_over_the_bound_is_never_sent_to_one_task(spark, data, monkeypatch):
    udb, p = workloads.embed_dims(spark, data, 7), MiningParams(min_sup_rel=0.13, tau=0.1)
    want = found(miners.mine(udb, p))
    one_task = []
    local_miner = miners._local_miner
    monkeypatch.setattr(miners, "_local_miner", lambda *a: one_task.append(a) or local_miner(*a))
    with pytest.raises(ValueError, match="too many"):
        miners.mine(udb, p, "local", local_bytes=100)
    assert found(miners.mine(udb, p, local_bytes=100, task_bytes=0)) == want == found(miners.mine(udb, p, local_bytes=100))
    assert found(miners.mine(udb, p, "auto", "levelwise", local_bytes=100)) == want and not one_task
    assert found(miners.mine(udb, p)) == want and len(one_task) == 1
    projections = []
    monkeypatch.setattr(miners, "_projections", lambda *a, own=miners._projections: projections.append(a) or own(*a))
    assert found(miners.mine(udb, p, local_bytes=100)) == want and len(projections) == 1
    monkeypatch.setattr(miners, "PROJECTED", 2)  # seven items a transaction make four rows of each
    assert found(miners.mine(udb, p, local_bytes=100)) == want and len(projections) == 1


def test_large_projections_are_split_by_pairs(spark, data):
    udb, p = workloads.embed_dims(spark, data, 7), MiningParams(min_sup_rel=0.13, tau=0.1)
    ranked = udb.df.join(miners.rank_items(udb, p, p.resolve(udb.n).min_sup).select("item", "rank"), "item").select("tid", "rank", "p")
    kinds = {(r.first_rank, r.second_rank) for r in miners._projections(ranked, udb.n * 24 * 4).select("first_rank", "second_rank").distinct().collect()}
    assert {(f, miners.WHOLE) for f in (3, 4, 5, 6)} | {(f, miners.ALONE) for f in (0, 1, 2)} | {(f, s) for f in (0, 1, 2) for s in range(f + 1, 7)} == kinds
    for size in (0, udb.n * 24 * 4):
        assert found(miners.mine(udb, p, "prefix", task_bytes=size)) == found(miners.mine(udb, p, "local"))


def test_plans_do_not_grow_with_items(spark):
    sizes = []
    for n in (5, 400):
        rows = [(t, f"i{k:03d}", 0.9) for t in range(3) for k in range(n)]
        udb = UncertainDB(spark.createDataFrame(rows, "tid long, item string, p double"))
        sizes.append(len(miners.mine(udb, MiningParams(min_sup=3, tau=0.99)).tree._jdf.queryExecution().analyzed().toString()))
    assert sizes[1] < 1.2 * sizes[0]


def test_recorded_nodes_and_memory(spark, data):
    udb = workloads.user_event(spark, data)
    by = {k: miners.mine(udb, MiningParams(min_sup_rel=0.3, keep_tree=k), measure_memory=True) for k in ("visited", "frequent", "none")}
    nodes = {k: r.tree.count() for k, r in by.items()}
    value = lambda r, c: {x.counter: x.value for x in r.metrics.collect()}[c]
    assert nodes["visited"] == value(by["none"], "nodes") > nodes["frequent"] >= value(by["none"], "maximal") > nodes["none"] == 0
    assert len({tuple(sorted(found(r))) for r in by.values()}) == 1
    assert value(by["visited"], "model_bytes") > value(by["none"], "model_bytes") > 0 and value(by["none"], "peak_alloc_mb") > 0
    full = miners.mine(udb, MiningParams(min_sup_rel=0.3, keep_tree="full"))
    assert full.tree.count() == miners.frequent(udb, MiningParams(min_sup_rel=0.3)).count() >= nodes["frequent"] and found(full) == found(by["none"])
    example = miners.mine(queries.example(spark), MiningParams(min_sup=3, keep_tree="full"))
    assert example.tree.count() == 13 and example.mpfi.count() == 3
    row = by["visited"].tree.where("esup is not null").first()
    assert abs(row.lb - bounds.lower_value(row.esup, 0.1)) < 1e-9 and abs(row.ub - bounds.upper_value(row.esup, 0.1)) < 1e-9


def test_bytes_of_entries_are_bounded():
    rng = np.random.default_rng(3)
    vertical = {r: (np.arange(500), rng.uniform(0.2, 1, 500)) for r in range(8)}
    params = MiningParams(min_sup=40, tau=0.3)
    whole, tight = stats.LocalEvaluator(vertical), stats.LocalEvaluator(vertical, keep_bytes=30_000)
    assert miners.depth_first(whole, 8, 40, params).maximal == miners.depth_first(tight, 8, 40, params).maximal
    assert tight.stored <= 30_000 and tight.peak < whole.peak


@settings(deadline=None, max_examples=60)
@given(PS, st.integers(1, 61), st.sampled_from(TAUS), st.sampled_from([1e-12, 1e-6, 1e-3]))
def test_certified_ends_agree_with_whole_distributions(ps, lam, tau, eps):
    ps = np.array(ps)
    whole = pmf.dp(ps)
    offset, window, lost = pmf.windowed(ps, eps, leaf=8)
    tail, count, certain = pmf.ends(window, offset, lam, tau, lost + 1e-12)
    if certain:
        assert (tail > tau) == (pmf.tail(whole, lam) > tau) and count == pmf.psup(whole, tau)


def test_exact_methods_give_one_answer():
    rows = [(t, "ABCDE"[i], 0.5 + ((t * 7 + i * 3) % 5) / 10) for t in range(30) for i in range(5) if (t + i) % 4]
    want = local(rows, 9, 0.4, "depth_first")[0]
    for exact in ("dp", "tail_dp", "charfn", "auto"):
        items = sorted("ABCDE", key=lambda i: (sum(p for _, j, p in rows if j == i), i))
        vertical = {k: (np.array([t for t, j, _ in rows if j == i]), np.array([p for _, j, p in rows if j == i])) for k, i in enumerate(items)}
        s = miners.depth_first(stats.LocalEvaluator(vertical, exact=exact), 5, 9, MiningParams(min_sup=9, tau=0.4, bounds="none", exact=exact))
        assert {"".join(sorted(items[r] for r in m)) for m in s.maximal} == want
    assert stats.choose_exact(10, 10, 0) == "tail_dp" and stats.choose_exact(10_000, 3, 5_000) == "charfn" and stats.choose_exact(10_000, 9_000, 5_000) == "tree"


def test_costs_and_fit(spark, data):
    udb = workloads.embed_dims(spark, data, 6)
    rows = metrics.cost_table(spark, udb, [(0.2, 0.9, 1.0), (0.2, 0.9, 0.5)], MiningParams(min_sup=1, max_candidates=10)).collect()
    assert [r.algorithm for r in rows] == list(metrics.ALGORITHMS) * 2 and [r.finished for r in rows] == [True, True, False] * 2
    assert rows[0].maximal == rows[1].maximal and rows[0].exact_calls <= rows[1].exact_calls and rows[3].model_bytes < rows[0].model_bytes
    slope, fit = metrics.fitted_costs([(n, 3e-9 * n * np.log2(n) ** 2) for n in (100, 1_000, 10_000)])
    assert abs(slope - 3e-9) < 1e-12 and fit > 0.999 and metrics.speedup(2.0, 0.5) == 4


def test_plans(spark, data):
    udb = workloads.basket_type(spark, data)
    plan = lambda df: df._jdf.queryExecution().executedPlan().toString()
    item = plan(stats.item_stats(udb))
    assert "BroadcastHashJoin" in item and "partial_" in item and "Python" not in item
    scan = plan(workloads.table(spark, data, "lineitem").where("l_quantity > 49").select("l_orderkey"))
    assert "PushedFilters: [IsNotNull(l_quantity), GreaterThan(l_quantity,49.0)]" in scan and "ReadSchema: struct<l_orderkey:bigint,l_quantity:double>" in scan


def test_sources_round_trip(spark, tmp_path):
    udb = queries.example(spark)
    rows = sorted(map(tuple, udb.df.collect()))
    io.write(udb, f"{tmp_path}/a")
    io.write(udb, f"{tmp_path}/b", "bands", 4)
    assert sorted(map(tuple, io.read_long(spark, f"{tmp_path}/a").df.collect())) == rows == sorted(map(tuple, io.read_long(spark, f"{tmp_path}/b").df.collect()))
    udb.horizontal().write.parquet(f"{tmp_path}/h")
    assert sorted(map(tuple, io.read_horizontal(spark, f"{tmp_path}/h").df.collect())) == rows
    text = udb.horizontal().select(F.concat_ws(" ", F.col("tid").cast("string"), F.array_join(F.transform("items", lambda x: F.concat_ws(":", x["item"], x["p"].cast("string"))), " ")))
    text.write.text(f"{tmp_path}/t")
    assert sorted(map(tuple, io.read_sparse_text(spark, f"{tmp_path}/t").df.collect())) == rows
    udb.df.write.csv(f"{tmp_path}/c")
    assert sorted(map(tuple, io.read_long(spark, f"{tmp_path}/c", "csv").df.collect())) == rows
    for fmt in ("parquet", "json", "csv"):
        io.write_result(miners.mine(udb, MiningParams(min_sup=3)), f"{tmp_path}/r_{fmt}", fmt)
        assert spark.read.format(fmt).load(f"{tmp_path}/r_{fmt}/mpfi").count() == 3
    some = io.read_items(spark, f"{tmp_path}/b", ["A", "E"], 4)
    assert sorted(map(tuple, some.df.collect())) == [r for r in rows if r[1] in "AE"]
    plan = some.df._jdf.queryExecution().executedPlan().toString()
    assert "(band#" in plan and "PartitionFilters: [" in plan and "PushedFilters: [In(item, [A,E])]" in plan
    io.write_bucketed(udb, "umine_bucketed", 4)
    try:
        table = spark.table("umine_bucketed")
        assert sorted(map(tuple, table.collect())) == rows
        assert "Exchange" not in table.groupBy("tid").count()._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.sql("DROP TABLE umine_bucketed")
    tuples = UncertainDB.from_tuple_uncertain(spark.createDataFrame([(1, ["a", "b", "a"], 0.5)], "tid long, items array<string>, p double"))
    assert sorted(map(tuple, tuples.df.collect())) == [(1, "a", 0.5), (1, "b", 0.5)]
    with pytest.raises(Exception, match="out of range"):
        UncertainDB.from_tuple_uncertain(spark.createDataFrame([(1, ["a"], 1.5)], "tid long, items array<string>, p double")).df.collect()


def test_synthetic_tables_do_not_depend_on_partitions(spark):
    a = io.synth(spark, 300, 50, 6, 0.5, 0.3)
    assert sorted(map(tuple, a.df.collect())) == sorted(map(tuple, io.synth(spark, 300, 50, 6, 0.5, 0.3).df.repartition(3).collect()))
    assert a.df.where("p <= 0 or p > 1").count() == 0
    lengths = a.df.groupBy("tid").count().agg(F.avg("count")).first()[0]
    assert 5.8 < lengths < 6.2


def test_synthetic_tables_have_the_published_shape(spark, data):
    for r in queries.QUERIES["synth_profile"](spark, data).collect():
        _, _, items, low, mean, high, _, _ = next(t for t in queries._TABLE2 if t[0] == r.dataset)
        assert (r.min_len, r.max_len) == (low, high) and abs(r.mean_len / mean - 1) < 0.02 and r["items"] > 0.98 * items


def test_streams_equal_tables(spark, data, tmp_path):
    events = workloads.table(spark, data, "events")
    events.write.parquet(f"{tmp_path}/e")
    stream = windows.window_esup(windows.read_events(spark, f"{tmp_path}/e"), "1 day")
    q = stream.writeStream.format("memory").queryName("w").outputMode("complete").trigger(availableNow=True).option("checkpointLocation", f"{tmp_path}/c").start()
    q.awaitTermination(120)
    shown = lambda df: sorted((str(r.start), r.event_type, r.sup, round(r.esup, 6), r.decision) for r in df.collect())
    assert shown(spark.table("w")) == shown(windows.window_esup(events, "1 day"))


def test_closed_windows_are_mined_whole(spark, data, tmp_path):
    """Users' events of a day come in several files; each file is a micro-batch of its own."""
    events = workloads.table(spark, data, "events").orderBy("ts")
    parts = events.withColumn("part", F.ntile(6).over(Window.orderBy("ts", "event_id")))
    for k in range(1, 7):
        parts.where(F.col("part") == k).drop("part").coalesce(1).write.mode("append").parquet(f"{tmp_path}/e")
    last = events.agg(F.max("ts")).first()[0]
    got, epochs = {}, set()

    def sink(df, epoch):
        epochs.add(epoch)
        for r in df.collect():
            got.setdefault(r.start, set()).add("".join(r.itemset))

    q = windows.mine_windows(windows.read_events(spark, f"{tmp_path}/e", maxFilesPerTrigger=1), MiningParams(min_sup_rel=0.3), sink, f"{tmp_path}/c", "7 days", "1 day")
    q.awaitTermination(300)
    whole = windows.closed_windows(events, "7 days").persist()
    closed = [r.start for r in whole.select("start").distinct().collect() if r.start + dt.timedelta(days=8) < last]
    assert len(closed) > 1 and len(epochs) > 1 and set(closed) <= set(got)
    for start in closed:
        assert got[start] == found(miners.mine(UncertainDB(whole.where(F.col("start") == F.lit(start))), MiningParams(min_sup_rel=0.3)))
    assert windows.late_rows(q) == 0
    early = spark.createDataFrame([(10**9, events.agg(F.min("ts")).first()[0], 1, "late", 1.0, "{}")], windows.EVENTS)
    early.coalesce(1).write.mode("append").parquet(f"{tmp_path}/e")
    q = windows.mine_windows(windows.read_events(spark, f"{tmp_path}/e", maxFilesPerTrigger=1), MiningParams(min_sup_rel=0.3), lambda df, epoch: None, f"{tmp_path}/c", "7 days", "1 day")
    q.awaitTermination(120)
    assert windows.late_rows(q) > 0


def test_running_distributions_equal_whole_ones(spark, data, tmp_path):
    events = workloads.table(spark, data, "events")
    parts = events.withColumn("part", F.col("event_id") % 3)
    for k in range(3):
        parts.where(F.col("part") == k).drop("part").coalesce(1).write.mode("append").parquet(f"{tmp_path}/e")
    got = {}

    def keep(df, epoch):
        got.update({r["item"]: r for r in df.collect()})

    stream = windows.running_support(windows.read_events(spark, f"{tmp_path}/e", maxFilesPerTrigger=1), 60, 0.1, late="100 days")
    q = stream.writeStream.foreachBatch(keep).outputMode("update").option("checkpointLocation", f"{tmp_path}/c").trigger(availableNow=True).start()
    q.awaitTermination(300)
    rows = events.where("value > 0").select("event_type", (F.col("value") / (F.col("value") + 50)).alias("p")).collect()
    assert {r.event_type for r in rows} == set(got)
    for item, r in got.items():
        d = pmf.tree(np.array([x.p for x in rows if x.event_type == item]))
        assert r.n == len(d) - 1 and abs(r.tail - pmf.tail(d, 60)) < 1e-9 and r.psup == pmf.psup(d, 0.1) and r.certain


def test_registered_queries_equal_their_sql(spark, data):
    from verify import compare

    names = ["u1_profile", "u5_pmf_tree", "u1_tail_charfn", "u4_psup_all", "u3_decide_pairs_both", "u6_mpfi_local", "u4_mpfi_prefix", "u7k8_mpfi_topdown", "u5_mpfi_tuple_model", "u5_tau_sweep", "u6_session_esup", "u3_grouping_sets", "u5_udtf_mine"]
    said = {n: compare(spark, n, queries.QUERIES[n], queries.ORACLES[n], data) for n in names}
    assert all("equal" in s for s in said.values()), said


def test_expected_frequent_has_no_largest_size(spark):
    rows = [(tid, f"i{k:02d}", 1.0) for tid in (1, 2) for k in range(14)] + [(3, "i00", 1.0)]
    udb = UncertainDB.from_long(spark.createDataFrame(rows, "tid long, item string, p double"))
    sizes = {len(r.itemset): r.n for r in miners.expected_frequent(udb, 2.0).groupBy("itemset").count().withColumnRenamed("count", "n").collect()}
    assert max(sizes) == 14 and set(sizes.values()) == {1}


def test_document_terms_are_mined_whole(spark, data):
    udb = workloads.doc_terms(spark, data)
    want = {r["item"] for r in stats.item_stats(udb).collect() if bounds.thresholds(int(np.ceil(0.3 * udb.n)), 0.9)[1] <= r.esup}
    got = {x for r in queries.QUERIES["u8_mpfi"](spark, data).collect() for x in r.itemset.split("|")}
    assert len(got) > 12 and want and want <= got


def test_local_queries_beyond_one_task(spark, data, monkeypatch):
    want = {tuple(r) for r in queries.QUERIES["u3_mpfi_local"](spark, data).collect()}
    mine = miners.mine
    monkeypatch.setattr(miners, "mine", lambda *a, **kw: mine(*a, **kw, local_bytes=1_000, task_bytes=1_000))
    with pytest.raises(ValueError, match="too many"):
        miners.mine(workloads.cust_brand(spark, data), MiningParams(min_sup_rel=0.3, tau=0.9), "local")
    assert {tuple(r) for r in queries.QUERIES["u3_mpfi_local"](spark, data).collect()} == want


def test_sums_from_the_end_take_frames_that_grow(spark, data, monkeypatch):
    plan = queries.QUERIES["u2_reverse_cum"](spark, data)._jdf.queryExecution().executedPlan().toString().lower()
    assert "windowspecdefinition" in plan and "unboundedfollowing" not in plan and "unboundedpreceding" in plan
    rows = [(t, "a", (t * 7 % 50 + 1) / 50) for t in range(500)] + [(1, "b", 1 / 3)]
    monkeypatch.setitem(workloads.WORKLOADS, "u2", lambda s, d: UncertainDB(s.createDataFrame(rows, "tid long, item string, p double")))
    got = {(r["item"], r.tid): r.rest for r in queries.QUERIES["u2_reverse_cum"](spark, data).collect()}
    for item in "ab":
        own = sorted(((-round(p, 6), t) for t, i, p in rows if i == item), reverse=True)
        for k, (_, t) in enumerate(own):
            assert got[item, t] == pytest.approx(-sum(x for x, _ in own[: k + 1]), abs=1e-6)
    assert len(got) == len(rows)


def test_fold_in_array_functions_holds_the_states_that_count(spark, data, monkeypatch):
    ps = np.random.default_rng(5).uniform(0.01, 0.99, 30_000)
    rows = [(t, "a", float(p)) for t, p in enumerate(ps)] + [(1, "b", 0.25), (1, "c", 1.0), (2, "c", 1.0)]
    table = spark.createDataFrame(rows, "tid long, item string, p double")
    monkeypatch.setitem(workloads.WORKLOADS, "u5", lambda s, d: UncertainDB(table))
    began = time.monotonic()
    got = {(r["item"], r.k): r.q for r in queries.QUERIES["u5_pmf_dp"](spark, data).collect()}
    assert time.monotonic() - began < 30  # a step over all states takes far longer
    want = {("a", k): q for k, q in enumerate(pmf.tree(ps)) if round(q, 6) > 0} | {("b", 0): 0.75, ("b", 1): 0.25, ("c", 2): 1.0}
    assert got.keys() == want.keys() and all(abs(got[k] - q) < 1e-6 for k, q in want.items())


@pytest.mark.parametrize("name", ["f1_pmf", "f1_mpfi_1_01", "f1_mpfi_1_05", "f1_mpfi_2_01", "f2_mpfi", "f2_bounds", "f2_psup", "thresholds_grid"])
def test_worked_queries_read_given_tables(spark, data, name):
    from verify import compare

    assert "FROM events" in queries.ORACLES[name] or "FROM orders" in queries.ORACLES[name]
    assert "equal" in compare(spark, name, queries.QUERIES[name], queries.ORACLES[name], data)
