"""Registered queries of the mining operators, and the same results in DuckDB SQL.

Itemsets are written as their sorted members joined by ``|``, real numbers rounded to six places.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions import bounds
from .functions import sql as sql_functions
from .model import UncertainDB
from .operators import coverage, metrics, miners, stats
from .params import MiningParams
from .plans import planner
from .sources import io, workloads
from .streaming import windows

Query = Callable[[SparkSession, str], DataFrame]

# --- uncertain tables in SQL -------------------------------------------------------------------------------------------

_TERMS = "SELECT tid, item, 1 - pow(0.5, count(*)) AS p FROM (SELECT {id} AS tid, unnest(string_split_regex(lower(text), '[^\\p{{L}}]+')) AS item FROM {src}) WHERE item <> '' GROUP BY ALL"
_LINES = "SELECT {tid} AS tid, {item} AS item, max(l_quantity) / 50 AS p FROM lineitem JOIN part ON l_partkey = p_partkey {more} GROUP BY ALL"
UT = {
    "u1": _LINES.format(tid="l_orderkey", item="p_type", more=""),
    "u2": _LINES.format(tid="l_orderkey", item="p_brand", more=""),
    "u3": _LINES.format(tid="o_custkey", item="p_brand", more="JOIN orders ON l_orderkey = o_orderkey"),
    "u4": "SELECT l_suppkey AS tid, p_type AS item, 1 - 5 * avg(l_discount) AS p FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY ALL",
    "u5": "SELECT user_id AS tid, event_type AS item, avg(value) / (avg(value) + 20) AS p FROM events GROUP BY ALL",
    "u6": "SELECT user_id * 100000 + date_diff('day', DATE '1970-01-01', CAST(ts AS DATE)) AS tid, event_type AS item, max(value) / (max(value) + 50) AS p FROM events GROUP BY ALL",
    "u7": "SELECT vec_id AS tid, 'd' || lpad(CAST(d AS VARCHAR), 2, '0') AS item, 1 / (1 + exp(-8 * CAST(embedding[d] AS DOUBLE))) AS p FROM embeddings, range(1, 65) AS r(d) WHERE d <= len(embedding)",
    "u7k8": "SELECT vec_id AS tid, 'd' || lpad(CAST(d AS VARCHAR), 2, '0') AS item, 1 / (1 + exp(-8 * CAST(embedding[d] AS DOUBLE))) AS p FROM embeddings, range(1, 9) AS r(d)",
    "u8": _TERMS.format(id="doc_id", src="documents"),
    "u9": _TERMS.format(id="conv_id", src="conversations"),
    "u10": "SELECT l_orderkey AS tid, CAST(l_partkey AS VARCHAR) AS item, 1 - product(1 - (0.98 - 4 * l_discount)) AS p FROM lineitem GROUP BY ALL",
    "u12": "SELECT tid, lower(tag) AS item, 1 - pow(0.5, count(*)) AS p FROM (SELECT page_id AS tid, unnest(regexp_extract_all(html, '<([a-zA-Z][a-zA-Z0-9]*)', 1)) AS tag FROM pages) GROUP BY ALL",
    "u13": _TERMS.format(id="doc_id", src="documents SEMI JOIN (SELECT doc_id FROM labels WHERE quality = 1 AND toxic = 0) USING (doc_id)"),
}


def _lb(tau: float) -> str:
    return f"greatest(0, esup - sqrt(-2 * esup * ln({1 - tau!r})))"


def _ub(tau: float) -> str:
    return f"(2 * esup - ln({tau!r}) + sqrt(pow(ln({tau!r}), 2) - 8 * esup * ln({tau!r}))) / 2"


def _decision(lam: str, tau: float, kinds: str = "both") -> str:
    up = f"WHEN {_ub(tau)} <= {lam} THEN 'INFREQ_UB'" if kinds in ("both", "upper") else ""
    low = f"WHEN {_lb(tau)} >= {lam} THEN 'FREQ_LB'" if kinds in ("both", "lower") else ""
    return f"CASE WHEN sup < {lam} THEN 'INFREQ_COUNT' {up} {low} ELSE 'UNDECIDED' END"


_ITEM_STATS = "SELECT item, count(*) AS sup, sum(p) AS esup FROM ut GROUP BY item"
_SETS = """sets AS (
  SELECT [item] AS s, tid, p FROM ut
  UNION ALL SELECT list_append(x.s, u.item), x.tid, {combined} FROM sets x JOIN ut u ON x.tid = u.tid AND u.item > x.s[-1])"""
_FACTOR = "list_transform(range(1, len(acc) + 2), lambda i: coalesce(acc[i], 0) * (1 - x[1]) + coalesce(acc[i - 1], 0) * x[1])"
_PMF = f"list_reduce(list_prepend([1.0::DOUBLE], list(CASE WHEN p IS NULL THEN NULL ELSE [p::DOUBLE] END)), lambda acc, x: {_FACTOR})"


def _pmf_sets(ut: str, model: str = "attribute") -> str:
    """CTE up to ``dist`` (s, sup, esup, pmf) of all itemsets, one factor at a time."""
    return f"WITH RECURSIVE ut AS ({ut}), total AS (SELECT count(DISTINCT tid) AS n FROM ut), {_SETS.format(combined='x.p * u.p' if model == 'attribute' else 'x.p')}, dist AS (SELECT s, count(*) AS sup, sum(p) AS esup, {_PMF} AS pmf FROM sets GROUP BY s)"


def _charfn_sets(ut: str, lam: str) -> str:
    """CTE up to ``dist`` (s, sup, esup, tail) by the characteristic function: for larger tables."""
    return f"""WITH RECURSIVE ut AS ({ut}), total AS (SELECT count(DISTINCT tid) AS n FROM ut), lam AS (SELECT {lam} AS lam FROM total), {_SETS.format(combined='x.p * u.p')},
      hist AS (SELECT s, p, count(*) AS c FROM sets GROUP BY ALL),
      size AS (SELECT s, sum(c) AS sup, sum(c * p) AS esup FROM hist GROUP BY s),
      grid AS (SELECT s, sup, j, 2 * pi() * j / (sup + 1) AS w FROM size, lam, LATERAL (SELECT unnest(range(0, CAST(sup AS BIGINT) + 1)) AS j) WHERE sup >= lam),
      logs AS (SELECT s, sup, j, w, sum(c * 0.5 * ln(greatest(1 - 2 * p * (1 - p) * (1 - cos(w)), 1e-300))) AS m, sum(c * atan2(p * sin(w), 1 - p + p * cos(w))) AS a FROM grid JOIN hist USING (s) GROUP BY ALL),
      tails AS (SELECT s, sum(exp(m) * CASE WHEN j = 0 THEN sup + 1 - lam ELSE (cos(a - w * lam) - cos(a - w * (sup + 1)) - cos(a - w * (lam - 1)) + cos(a - w * sup)) / (2 - 2 * cos(w)) END) / max(sup + 1) AS tail FROM logs, lam GROUP BY s),
      dist AS (SELECT s, CAST(sup AS BIGINT) AS sup, esup, coalesce(tail, 0) AS tail FROM size LEFT JOIN tails USING (s))"""


def _level_sets(ut: str, least: str, depth: int) -> str:
    """CTE up to ``sets`` (s, tid, p) of all itemsets whose expected support exceeds ``least`` (an expression over n), size by size, which is enough
    since it never grows with the itemset; ``deep`` has a row if ``depth`` sizes were not enough."""
    parts = [f"WITH ut AS ({ut}), total AS (SELECT count(DISTINCT tid) AS n FROM ut), s1 AS (SELECT [item] AS s, tid, p FROM ut)"]
    for k in range(1, depth + 1):
        parts.append(f"a{k} AS MATERIALIZED (SELECT s{k}.* FROM s{k} SEMI JOIN (SELECT s FROM s{k}, total GROUP BY s, n HAVING sum(p) >= {least}) USING (s))")
        parts.append(f"s{k + 1} AS (SELECT list_append(x.s, u.item) AS s, x.tid, x.p * u.p AS p FROM a{k} x JOIN (SELECT ut.* FROM ut JOIN (SELECT DISTINCT s[1] AS item FROM a1) USING (item)) u ON x.tid = u.tid AND u.item > x.s[-1])")
    parts.append("sets AS (" + " UNION ALL ".join(f"SELECT * FROM a{k}" for k in range(1, depth + 1)) + ")")
    parts.append(f"deep AS (SELECT s FROM s{depth + 1}, total GROUP BY s, n HAVING sum(p) >= {least})")
    return ", ".join(parts)


def _level_mpfi(u: str, rel: float, tau: float, depth: int) -> str:
    """Maximal itemsets among those that Markov's inequality leaves (a frequent one has an expected support of over tau times the minimum)."""
    cte = _charfn_sets(UT[u], _lam(rel)).replace(f"WITH RECURSIVE ut AS ({UT[u]}), total AS (SELECT count(DISTINCT tid) AS n FROM ut)", _level_sets(UT[u], f"{tau!r} * {_lam(rel)}", depth)).replace(f", {_SETS.format(combined='x.p * u.p')}", "")
    return f"{_maximal(cte, f'tail > {tau!r}')} UNION ALL SELECT 'too deep', 0 FROM deep"


def _lam(rel: float) -> str:
    return f"CAST(greatest(1, ceil({rel!r} * n - 1e-9)) AS BIGINT)"


def _tail(lam: str) -> str:
    return f"coalesce(list_sum(list_slice(pmf, {lam} + 1, len(pmf))), 0)"


def _maximal(cte: str, frequent: str, tail: str = "") -> str:
    return f"{cte}, pfi AS (SELECT s FROM dist, total WHERE {frequent}) SELECT array_to_string(s, '|') AS itemset, len(s) AS size FROM pfi a WHERE NOT EXISTS (SELECT 1 FROM pfi b WHERE len(b.s) > len(a.s) AND list_has_all(b.s, a.s))"


def mpfi_sql(u: str, rel: float, tau: float, model: str = "attribute") -> str:
    if u in ("u1", "u6"):
        return _maximal(_charfn_sets(UT[u], _lam(rel)), f"tail > {tau!r}")
    ut = UT[u] if model == "attribute" else TUPLE_UT
    return _maximal(_pmf_sets(ut, model), f"{_tail(_lam(rel))} > {tau!r}")


#: Users' events as tuple-uncertain transactions: one probability a user.
TUPLE_UT = "SELECT tid, item, p FROM (SELECT user_id AS tid, event_type AS item FROM events GROUP BY ALL HAVING count(*) >= 8) JOIN (SELECT user_id AS tid, avg(value) / (avg(value) + 20) AS p FROM events GROUP BY user_id) USING (tid)"


def tuple_events(spark: SparkSession, sf_dir: str) -> UncertainDB:
    events = workloads.table(spark, sf_dir, "events")
    chance = events.groupBy(F.col("user_id").alias("tid")).agg((F.avg("value") / (F.avg("value") + 20)).alias("p"))
    items = events.groupBy(F.col("user_id").alias("tid"), F.col("event_type").alias("item")).count().where("count >= 8").select("tid", "item")
    return UncertainDB(items.join(chance, "tid"))


# --- helpers ----------------------------------------------------------------------------------------------------------


def flat(df: DataFrame) -> DataFrame:
    """Arrays joined, reals rounded."""
    return df.select(*[F.array_join(c, "|").alias(c) if t.startswith("array") else F.round(c, 6).alias(c) if t in ("double", "float") else F.col(c) for c, t in df.dtypes])


def _load(u: str) -> Callable[[SparkSession, str], UncertainDB]:
    return workloads.WORKLOADS[u]


def _mpfi(u: str, rel: float, tau: float, engine: str = "auto", algorithm: str = "depth_first", **switches) -> Query:
    """With ``local`` the table is mined in one task as long as it fits there; a larger one goes to the engine that its size calls for."""
    engine = "auto" if engine == "local" else engine

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        return flat(miners.mine(_load(u)(spark, sf_dir), MiningParams(min_sup_rel=rel, tau=tau, **switches), engine, algorithm).mpfi)

    return query


def _lam_of(udb: UncertainDB, rel: float) -> int:
    return MiningParams(min_sup_rel=rel).resolve(udb.n).min_sup


def _all_sets(udb: UncertainDB, spark: SparkSession) -> DataFrame:
    """Candidates: every itemset over the items of a table of few items."""
    sql_functions.register(spark)
    items = udb.df.agg(F.sort_array(F.collect_set("item")).alias("items"))
    items.createOrReplaceTempView("umine_items")
    out = spark.sql("SELECT s.itemset FROM umine_items, LATERAL subsets(items, 16) s")
    return out.select(F.row_number().over(Window.orderBy("itemset")).alias("cand_id"), "itemset")


# --- queries ----------------------------------------------------------------------------------------------------------

QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def _add(name: str, query: Query, oracle: str | None = None) -> None:
    QUERIES[name] = query
    if oracle:
        ORACLES[name] = oracle


for _u in UT:
    _add(f"{_u}_uncertain_long", lambda s, d, u=_u: flat(_load(u)(s, d).df), f"SELECT tid, item, round(p, 6) AS p FROM ({UT[_u]})")
    _profile = f"""WITH ut AS ({UT[_u]}), l AS (SELECT count(*) AS l FROM ut GROUP BY tid),
      a AS (SELECT count(*) AS n, min(l) AS min_len, max(l) AS max_len, avg(l) AS mean_len FROM l), b AS (SELECT count(DISTINCT item) AS items, avg(p) AS mean_p, var_pop(p) AS var_p, min(p) AS min_p, max(p) AS max_p FROM ut)
      SELECT n, min_len, max_len, round(mean_len, 6) AS mean_len, items, round(mean_p, 6) AS mean_p, round(var_p, 6) AS var_p, round(min_p, 6) AS min_p, round(max_p, 6) AS max_p, round(items / mean_len, 6) AS density_ratio FROM a, b"""
    _add(f"{_u}_profile", lambda s, d, u=_u: flat(metrics.profile(_load(u)(s, d))), _profile)

for _u in ("u1", "u3", "u5"):
    _add(f"{_u}_item_support", lambda s, d, u=_u: flat(stats.item_stats(_load(u)(s, d)).select("item", "sup")), f"WITH ut AS ({UT[_u]}) SELECT item, count(*) AS sup FROM ut GROUP BY item")
    _add(f"{_u}_item_esup", lambda s, d, u=_u: flat(stats.item_stats(_load(u)(s, d)).select("item", "sup", "esup", "var")), f"WITH ut AS ({UT[_u]}) SELECT item, count(*) AS sup, round(sum(p), 6) AS esup, round(sum(p * (1 - p)), 6) AS var FROM ut GROUP BY item")
_add("u1_horizontal", lambda s, d: _load("u1")(s, d).horizontal().select("tid", F.array_join(F.transform("items", lambda x: x["item"]), "|").alias("items")), f"WITH ut AS ({UT['u1']}) SELECT tid, string_agg(item, '|' ORDER BY item) AS items FROM ut GROUP BY tid")
_add("u5_vertical", lambda s, d: _load("u5")(s, d).vertical().select("item", F.size("entries").alias("n"), F.array_join(F.transform("entries", lambda x: x["tid"].cast("string")), "|").alias("tids")), f"WITH ut AS ({UT['u5']}) SELECT item, count(*) AS n, string_agg(CAST(tid AS VARCHAR), '|' ORDER BY tid) AS tids FROM ut GROUP BY item")

for _by, _keys in (("esup", "round(esup, 9), item"), ("sup", "sup, item"), ("esup_desc", "round(esup, 9) DESC, item"), ("label", "item")):
    _add(f"u1_item_order_{_by}", lambda s, d, by=_by: miners.rank_items(_load("u1")(s, d), MiningParams(min_sup=1, order_by=by), None, False).select("item", F.col("rank").cast("long").alias("rank")), f"WITH ut AS ({UT['u1']}) SELECT item, row_number() OVER (ORDER BY {_keys}) - 1 AS rank FROM ({_ITEM_STATS})")
_PSUP = "coalesce(list_max(list_filter(range(0, len(pmf)), lambda i: list_sum(list_slice(pmf, i + 1, len(pmf))) > {tau})), 0)"
_add("u5_item_order_psup", lambda s, d: miners.rank_items(_load("u5")(s, d), MiningParams(min_sup=1, order_by="psup"), None, False).select("item", "psup", F.col("rank").cast("long").alias("rank")), f"{_pmf_sets(UT['u5'])}, x AS (SELECT s[1] AS item, {_PSUP.format(tau=0.1)} AS psup FROM dist WHERE len(s) = 1) SELECT item, psup, row_number() OVER (ORDER BY psup, item) - 1 AS rank FROM x")
_add("u2_item_prune", lambda s, d: flat(miners.rank_items(u := _load("u2")(s, d), MiningParams(min_sup_rel=0.06), _lam_of(u, 0.06)).select("item", "sup", "esup")), f"WITH ut AS ({UT['u2']}), total AS (SELECT count(DISTINCT tid) AS n FROM ut) SELECT item, sup, round(esup, 6) AS esup FROM ({_ITEM_STATS}), total WHERE {_decision(_lam(0.06), 0.1, 'upper')} = 'UNDECIDED'")
_PAIRS = "SELECT a.item AS a, b.item AS b, count(*) AS sup, sum(a.p * b.p) AS esup FROM ut a JOIN ut b ON a.tid = b.tid AND a.item < b.item GROUP BY ALL"
for _u in ("u1", "u3"):
    _add(f"{_u}_pair_esup", lambda s, d, u=_u: flat(stats.pair_stats(_load(u)(s, d)).drop("var")), f"WITH ut AS ({UT[_u]}) SELECT a, b, sup, round(esup, 6) AS esup FROM ({_PAIRS})")
_add("u1_triple_esup", lambda s, d: flat(stats.triple_stats(_load("u1")(s, d))), f"WITH ut AS ({UT['u1']}) SELECT a.item AS a, b.item AS b, c.item AS c, count(*) AS sup, round(sum(a.p * b.p * c.p), 6) AS esup FROM ut a JOIN ut b ON a.tid = b.tid AND a.item < b.item JOIN ut c ON a.tid = c.tid AND b.item < c.item GROUP BY ALL")
_add("u4_itemset_esup", lambda s, d: flat(stats.expected_support(u := _load("u4")(s, d), _all_sets(u, s))), f"WITH RECURSIVE ut AS ({UT['u4']}), {_SETS.format(combined='x.p * u.p')} SELECT array_to_string(s, '|') AS itemset, count(*) AS sup, round(sum(p), 6) AS esup FROM sets GROUP BY s")


def _first_pair_prob(spark: SparkSession, sf_dir: str) -> DataFrame:
    udb = _load("u5")(spark, sf_dir)
    names = [r["item"] for r in udb.df.select("item").distinct().orderBy("item").limit(2).collect()]
    return flat(stats.itemset_prob(udb, names))


_add("u5_itemset_prob", _first_pair_prob, f"WITH ut AS ({UT['u5']}), few AS (SELECT DISTINCT item FROM ut ORDER BY item LIMIT 2) SELECT tid, round(product(p), 6) AS p FROM ut SEMI JOIN few USING (item) GROUP BY tid HAVING count(*) = 2")

for _u, _rel in (("u4", 0.3), ("u1", 0.05)):
    _add(f"{_u}_expected_frequent", lambda s, d, u=_u, r=_rel: flat(miners.expected_frequent(x := _load(u)(s, d), r * x.n)), f"WITH RECURSIVE ut0 AS ({UT[_u]}), total AS (SELECT count(DISTINCT tid) AS n FROM ut0), ut AS (SELECT * FROM ut0 SEMI JOIN (SELECT item FROM ut0, total GROUP BY item, n HAVING sum(p) >= {_rel!r} * n) USING (item)), {_SETS.format(combined='x.p * u.p')} SELECT array_to_string(s, '|') AS itemset, count(*) AS sup, round(sum(p), 6) AS esup FROM sets, total GROUP BY s, n HAVING sum(p) >= {_rel!r} * n")
for _u, _rel, _depth in (("u9", 0.7, 8), ("u8", 0.3, 8)):
    _add(f"{_u}_expected_frequent", lambda s, d, u=_u, r=_rel: flat(miners.expected_frequent(x := _load(u)(s, d), r * x.n)), f"{_level_sets(UT[_u], f'{_rel!r} * n', _depth)} SELECT array_to_string(s, '|') AS itemset, count(*) AS sup, round(sum(p), 6) AS esup FROM sets GROUP BY s UNION ALL SELECT 'too deep', 0, 0 FROM deep")
_add("u4_maximal_expected", lambda s, d: flat(miners.maximal_expected(x := _load("u4")(s, d), 0.3 * x.n)), f"WITH RECURSIVE ut AS ({UT['u4']}), total AS (SELECT count(DISTINCT tid) AS n FROM ut), {_SETS.format(combined='x.p * u.p')}, f AS (SELECT s, count(*) AS sup, sum(p) AS esup FROM sets, total GROUP BY s, n HAVING sum(p) >= 0.3 * n) SELECT array_to_string(s, '|') AS itemset, sup, round(esup, 6) AS esup FROM f a WHERE NOT EXISTS (SELECT 1 FROM f b WHERE len(b.s) > len(a.s) AND list_has_all(b.s, a.s))")


# Distributions and probabilistic support.
def _pmf_rows(u: str) -> Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        dist = stats.distributed_pmf(_load(u)(spark, sf_dir).df, "item")
        return flat(dist.select("item", F.posexplode("pmf").alias("k", "q")).select("item", F.col("k").cast("long").alias("k"), "q").where("round(q, 6) > 0"))

    return query


def _udf_pmf(spark: SparkSession, sf_dir: str) -> DataFrame:
    ps = _load("u5")(spark, sf_dir).df.groupBy("item").agg(F.sort_array(F.collect_list("p")).alias("ps"))
    return flat(ps.select("item", F.posexplode(sql_functions.support_pmf("ps")).alias("k", "q")).select("item", F.col("k").cast("long").alias("k"), "q").where("round(q, 6) > 0"))


#: States below this are left out of the fold: all of them together hold less than rounding adds to the others.
TINY = 1e-30


def _dp_in_sql(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One factor at a time in array functions, without Python.

    After every 64 factors the ends whose states are below ``TINY`` go, so a step costs some standard deviations, not the number of factors.
    What is dropped in all is at most TINY for each state of the whole distribution.
    """
    zero = F.array(F.lit(0.0))
    rows = _load("u5")(spark, sf_dir).df.repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), "item")  # a number given: items stay in tasks of their own
    ps = rows.groupBy("item").agg(F.sort_array(F.collect_list("p")).alias("ps"))
    blocks = F.transform(F.sequence(F.lit(1), F.size("ps"), F.lit(64)), lambda i: F.slice("ps", i, 64))
    step = lambda acc, p: F.zip_with(F.concat(acc, zero), F.concat(zero, acc), lambda a, b: a * (1 - p) + b * p)
    low = lambda q: (F.array_position(F.transform(q, lambda x: x >= TINY), True) - 1).cast("int")  # noqa: E731  states below TINY at the front
    kept = lambda offset, q: F.struct((offset + low(q)).alias("offset"), F.slice(q, low(q) + 1, F.size(q) - low(q) - low(F.reverse(q))).alias("q"))
    block = lambda acc, x: F.get(F.transform(F.array(F.aggregate(x, acc["q"], step)), lambda q: kept(acc["offset"], q)), F.lit(0))
    dist = ps.select("item", F.aggregate(blocks, F.struct(F.lit(0).alias("offset"), F.array(F.lit(1.0)).alias("q")), block).alias("d"))
    return flat(dist.select("item", "d.offset", F.posexplode("d.q").alias("k", "q")).select("item", (F.col("k") + F.col("offset")).cast("long").alias("k"), "q").where("round(q, 6) > 0"))


_ITEM_PMF = f"{_pmf_sets(UT['u5'])} SELECT s[1] AS item, i AS k, round(pmf[i + 1], 6) AS q FROM dist, LATERAL (SELECT unnest(range(0, len(pmf))) AS i) WHERE len(s) = 1 AND round(pmf[i + 1], 6) > 0"
_add("u5_pmf_tree", _pmf_rows("u5"), _ITEM_PMF)
_add("u5_pmf_udf", _udf_pmf, _ITEM_PMF)
_add("u5_pmf_dp", _dp_in_sql, _ITEM_PMF)


def _tails(u: str, rel: float, how: str) -> Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        udb = _load(u)(spark, sf_dir)
        lam = _lam_of(udb, rel)
        if how == "charfn":
            return flat(stats.charfn_tail(udb.df.groupBy("item", "p").agg(F.count("*").alias("c")), lam, "item"))
        if how == "windowed":
            dist = stats.distributed_pmf(udb.df, "item", eps=1e-12)
            mass = F.aggregate(F.slice("pmf", F.greatest(F.lit(1), (lam - F.col("offset") + 1).cast("int")), F.size("pmf")), F.lit(0.0), lambda a, x: a + x)
            return flat(dist.select("item", F.when(F.col("offset") + F.size("pmf") <= lam, 0.0).otherwise(mass).alias("tail")))
        ps = udb.df.groupBy("item").agg(F.sort_array(F.collect_list("p")).alias("ps"))
        return flat(ps.select("item", sql_functions.support_tail("ps", F.lit(lam)).alias("tail")))

    return query


def _few_sets(udb: UncertainDB) -> list[str]:
    """All pairs over the items of a table of few items."""
    names = sorted(r["item"] for r in udb.df.select("item").distinct().collect())
    return [f"{a}|{b}" for i, a in enumerate(names) for b in names[i + 1 :]]


def _reverse_cum(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sums from each row on to the end of its item, taken from that end: a frame that starts at its first row grows by one row a step, while one
    that ends at the last row is summed anew for each. Millionths are summed as integers, so the direction changes nothing."""
    rest = Window.partitionBy("item").orderBy("p", F.desc("tid")).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return _load("u2")(spark, sf_dir).df.withColumn("p", F.round("p", 6)).select("item", "p", (F.sum(F.round(F.col("p") * 1_000_000).cast("long")).over(rest) / 1_000_000).alias("rest"), "tid")


def _certified(u: str, rel: float, tau: float) -> Query:
    """Items' decisions from windowed distributions, whole ones where a window leaves them open."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        udb = _load(u)(spark, sf_dir)
        lam = _lam_of(udb, rel)
        got = stats.certified_tails(udb.df, "item", lam, tau).persist()
        again = stats.certified_tails(udb.df.join(got.where("not certain"), "item", "left_semi"), "item", lam, tau, 0.0)
        return got.where("certain").unionByName(again).select("item", (F.col("tail") > tau).alias("frequent"), "psup")

    return query


def _tail_dp(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The truncated recurrence for every item, by a grouped map."""
    udb = _load("u5")(spark, sf_dir)
    lam = _lam_of(udb, 0.6)
    return flat(udb.df.groupBy("item").applyInPandas(sql_functions.tail_dp_of(lam), "item string, tail double"))


def _pmf_variants(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Divide and conquer by leaf size and by the length from which on the FFT is taken: the greatest difference from direct steps is 0."""
    rows = _load("u5")(spark, sf_dir).df.groupBy("item").applyInPandas(sql_functions.pmf_variants, "item string, leaf int, fft_min int, n_states long, difference double")
    return rows.select("item", "leaf", "fft_min", "n_states", F.round("difference", 9).alias("difference"))


_ITEM_TAIL = f"{_charfn_sets(UT['u1'], _lam(0.25)).replace(_SETS.format(combined='x.p * u.p'), 'sets AS (SELECT [item] AS s, tid, p FROM ut)')} SELECT s[1] AS item, round(least(1, greatest(0, tail)), 6) AS tail FROM dist"
_add("u1_tail_charfn", _tails("u1", 0.25, "charfn"), _ITEM_TAIL)
_add("u1_tail_windowed", _tails("u1", 0.25, "windowed"), _ITEM_TAIL)
_add("u5_tail_udf", _tails("u5", 0.6, "udf"), f"{_pmf_sets(UT['u5'])} SELECT s[1] AS item, round({_tail(_lam(0.6))}, 6) AS tail FROM dist, total WHERE len(s) = 1")
_add("u5_tail_dp", _tail_dp, f"{_pmf_sets(UT['u5'])} SELECT s[1] AS item, round({_tail(_lam(0.6))}, 6) AS tail FROM dist, total WHERE len(s) = 1")
_add("u5_pmf_variants", _pmf_variants, f"WITH ut AS ({UT['u5']}) SELECT item, leaf::INT AS leaf, fft_min::INT AS fft_min, count(*) + 1 AS n_states, 0.0::DOUBLE AS difference FROM ut, (VALUES (1, 8), (16, 64), (64, 512), (256, 32)) v(leaf, fft_min) GROUP BY ALL")
_ITEM_PSUP = f"{_pmf_sets(UT['u5'])} SELECT s[1] AS item, {_tail(_lam(0.6))} > {{tau}} AS frequent, {_PSUP} AS psup FROM dist, total WHERE len(s) = 1"
for _t in (1e-5, 0.1, 0.9):
    _add(f"u5_tail_certified_{_t:g}".replace(".", "").replace("-", ""), _certified("u5", 0.6, _t), _ITEM_PSUP.format(tau=repr(_t)))
_add("u2_reverse_cum", lambda s, d: flat(_reverse_cum(s, d)), f"WITH ut AS ({UT['u2']}) SELECT item, p, round(sum(p) OVER (PARTITION BY item ORDER BY p DESC, tid ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING), 6) AS rest, tid FROM (SELECT tid, item, round(p, 6) AS p FROM ut)")
_add("u5_is_frequent", lambda s, d: s.createDataFrame([(x, stats.is_frequent(u, x.split("|"), MiningParams(min_sup_rel=0.3))) for u in [_load("u5")(s, d)] for x in _few_sets(u)], "itemset string, frequent boolean"), f"{_pmf_sets(UT['u5'])} SELECT array_to_string(s, '|') AS itemset, {_tail(_lam(0.3))} > 0.1 AS frequent FROM dist, total WHERE len(s) = 2")
for _u in ("u4", "u5"):
    _add(f"{_u}_psup_all", lambda s, d, u=_u: flat(stats.prob_support(x := _load(u)(s, d), _all_sets(x, s), 0.1)), f"{_pmf_sets(UT[_u])} SELECT array_to_string(s, '|') AS itemset, {_PSUP.format(tau=0.1)} AS psup FROM dist")
_add("u5_psup_agg", lambda s, d: _load("u5")(s, d).df.groupBy("item").agg(sql_functions.psup_agg("p", F.lit(0.1)).alias("psup")), f"{_pmf_sets(UT['u5'])} SELECT s[1] AS item, {_PSUP.format(tau=0.1)} AS psup FROM dist WHERE len(s) = 1")

# The range and decisions by it.
_add("u1_bounds_items", lambda s, d: flat(stats.item_stats(_load("u1")(s, d)).select("item", bounds.lower("esup", 0.1).alias("lb"), bounds.upper("esup", 0.1).alias("ub"))), f"WITH ut AS ({UT['u1']}) SELECT item, round({_lb(0.1)}, 6) AS lb, round({_ub(0.1)}, 6) AS ub FROM ({_ITEM_STATS})")
_add("u3_bounds_pairs", lambda s, d: flat(stats.pair_stats(_load("u3")(s, d)).select("a", "b", bounds.lower("esup", 0.9).alias("lb"), bounds.upper("esup", 0.9).alias("ub"))), f"WITH ut AS ({UT['u3']}) SELECT a, b, round({_lb(0.9)}, 6) AS lb, round({_ub(0.9)}, 6) AS ub FROM ({_PAIRS})")
for _kind in ("both", "upper", "lower", "none"):
    _add(f"u3_decide_pairs_{_kind}", lambda s, d, k=_kind: stats.pair_stats(u := _load("u3")(s, d)).select("a", "b", bounds.decide("sup", "esup", _lam_of(u, 0.25), 0.9, k).alias("decision")), f"WITH ut AS ({UT['u3']}), total AS (SELECT count(DISTINCT tid) AS n FROM ut) SELECT a, b, {_decision(_lam(0.25), 0.9, _kind)} AS decision FROM ({_PAIRS}), total")
_add("u3_decide_pairs_markov", lambda s, d: stats.pair_stats(u := _load("u3")(s, d)).select("a", "b", bounds.decide("sup", "esup", _lam_of(u, 0.25), 0.9, "none", "markov").alias("decision")), f"WITH ut AS ({UT['u3']}), total AS (SELECT count(DISTINCT tid) AS n FROM ut) SELECT a, b, CASE WHEN sup < {_lam(0.25)} THEN 'INFREQ_COUNT' WHEN esup <= {_lam(0.25)} * 0.9 THEN 'INFREQ_MARKOV' ELSE 'UNDECIDED' END AS decision FROM ({_PAIRS}), total")


_BERN = "({side} {sign} (-ln({level!r}) / 3 + sqrt(ln({level!r}) * ln({level!r}) / 9 - 2 * var * ln({level!r}))))"
_add("u3_decide_pairs_bernstein", lambda s, d: stats.pair_stats(u := _load("u3")(s, d)).select("a", "b", bounds.decide("sup", "esup", _lam_of(u, 0.25), 0.9, "none", "bernstein", "var").alias("decision")), f"WITH ut AS ({UT['u3']}), total AS (SELECT count(DISTINCT tid) AS n FROM ut), x AS (SELECT a.item AS a, b.item AS b, count(*) AS sup, sum(a.p * b.p) AS esup, sum(a.p * b.p * (1 - a.p * b.p)) AS var FROM ut a JOIN ut b ON a.tid = b.tid AND a.item < b.item GROUP BY ALL) SELECT a, b, CASE WHEN sup < {_lam(0.25)} THEN 'INFREQ_COUNT' WHEN {_BERN.format(side='esup', sign='+', level=0.9)} <= {_lam(0.25)} THEN 'INFREQ_BERNSTEIN' WHEN {_BERN.format(side='esup', sign='-', level=1 - 0.9)} >= {_lam(0.25)} THEN 'FREQ_BERNSTEIN' ELSE 'UNDECIDED' END AS decision FROM x, total")


#: Minimum supports as shares of the customers with orders, and probabilities, of the grid.
_SHARES, _TAUS = (0.0001, 0.001, 0.01, 0.1, 0.5), (1e-5, 1e-3, 0.1, 0.5, 0.9)


def _threshold_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Both ends of the range, solved for the expected support, by minimum support and probability."""
    n = workloads.table(spark, sf_dir, "orders").agg(F.count_distinct("o_custkey").alias("n"))
    lams = n.select("n", F.explode(F.array(*map(F.lit, _SHARES))).alias("share")).select("share", F.greatest(F.lit(1), F.ceil(F.col("share") * F.col("n") - 1e-9)).cast("long").alias("lam"))
    ends = [F.struct(F.lit(t).alias("tau"), *(x.alias(c) for c, x in zip(("lo", "hi"), bounds.threshold_columns("lam", t), strict=True))) for t in _TAUS]
    return flat(lams.select("share", "lam", F.explode(F.array(*ends)).alias("x")).select("share", "lam", "x.*"))


_values = lambda xs: ", ".join(f"({x!r}::DOUBLE)" for x in xs)
_add("thresholds_grid", _threshold_grid, f"WITH total AS (SELECT count(DISTINCT o_custkey) AS n FROM orders), g AS (SELECT share, CAST(greatest(1, ceil(share * n - 1e-9)) AS BIGINT) AS lam, tau, -ln(tau) AS l, -2 * ln(1 - tau) AS c FROM total, (VALUES {_values(_SHARES)}) a(share), (VALUES {_values(_TAUS)}) b(tau)) SELECT round(share, 6) AS share, lam, round(tau, 6) AS tau, round(lam + l / 2 - sqrt(l * l + 8 * lam * l) / 2, 6) AS lo, round(lam + c / 2 + sqrt(c * c + 4 * c * lam) / 2, 6) AS hi FROM g")


def _quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    udb = _load("u5")(spark, sf_dir)
    cands = _all_sets(udb, spark).persist()
    both = stats.expected_support(udb, cands).join(stats.prob_support(udb, cands, 0.1), "itemset")
    return flat(metrics.bound_quality(both, _lam_of(udb, 0.3), 0.1))


_add("u5_bound_quality", _quality, f"{_pmf_sets(UT['u5'])}, x AS (SELECT s, esup, {_PSUP.format(tau=0.1)} AS psup FROM dist) SELECT array_to_string(s, '|') AS itemset, psup, round({_lb(0.1)}, 6) AS lb, round({_ub(0.1)}, 6) AS ub, {_lb(0.1)} <= psup AND psup < {_ub(0.1)} AS holds, {_ub(0.1)} <= {_lam(0.3)} OR {_lb(0.1)} >= {_lam(0.3)} AS settles FROM x, total")
_add("u4_staged_plan", lambda s, d: planner.staged_frequent(u := _load("u4")(s, d), _all_sets(u, s), MiningParams(min_sup_rel=0.3)).select(F.array_join("itemset", "|").alias("itemset"), F.col("decision").isin("FREQ_LB", "FREQ_EXACT").alias("frequent")), f"{_pmf_sets(UT['u4'])} SELECT array_to_string(s, '|') AS itemset, {_tail(_lam(0.3))} > 0.1 AS frequent FROM dist, total")

# Frequent itemsets.
for _u, _rel, _tau in (("u4", 0.3, 0.1), ("u5", 0.3, 0.1), ("u7k8", 0.13, 0.1)):
    _add(f"{_u}_pfi", lambda s, d, u=_u, r=_rel, t=_tau: flat(miners.frequent(_load(u)(s, d), MiningParams(min_sup_rel=r, tau=t)).select("itemset", "sup", "esup", "lb", "ub")), f"{_pmf_sets(UT[_u])} SELECT array_to_string(s, '|') AS itemset, sup, round(esup, 6) AS esup, round({_lb(_tau)}, 6) AS lb, round({_ub(_tau)}, 6) AS ub FROM dist, total WHERE {_tail(_lam(_rel))} > {_tau!r}")
_add("u1_pfi", lambda s, d: flat(miners.frequent(_load("u1")(s, d), MiningParams(min_sup_rel=0.08), "frontier").select("itemset", "sup", "esup")), f"{_charfn_sets(UT['u1'], _lam(0.08))} SELECT array_to_string(s, '|') AS itemset, sup, round(esup, 6) AS esup FROM dist WHERE tail > 0.1")

# Maximal ones: engines, switches, baselines.
for _name, _args, _kw in (
    ("u5_mpfi_local", ("u5", 0.35, 0.1), {"engine": "local"}), ("u6_mpfi_local", ("u6", 0.03, 0.1), {"engine": "local"}), ("u4_mpfi_local", ("u4", 0.3, 0.1), {"engine": "local"}), ("u7k8_mpfi_local", ("u7k8", 0.13, 0.9), {"engine": "local"}),
    ("u4_mpfi_prefix", ("u4", 0.3, 0.1), {"engine": "prefix"}), ("u5_mpfi_prefix", ("u5", 0.3, 0.9), {"engine": "prefix"}), ("u7k8_mpfi_prefix", ("u7k8", 0.13, 0.1), {"engine": "prefix"}),
    ("u1_mpfi_frontier", ("u1", 0.08, 0.1), {"engine": "frontier"}), ("u7k8_mpfi_frontier", ("u7k8", 0.13, 0.1), {"engine": "frontier"}), ("u5_mpfi_frontier_single", ("u5", 0.3, 0.1), {"engine": "frontier", "batch": 1}),
    ("u5_mpfi_no_cover", ("u5", 0.3, 0.1), {"use_cover": False}), ("u5_mpfi_no_bounds", ("u5", 0.3, 0.1), {"bounds": "none"}), ("u5_mpfi_upper_only", ("u5", 0.3, 0.1), {"bounds": "upper"}), ("u5_mpfi_lower_only", ("u5", 0.3, 0.1), {"bounds": "lower"}),
    ("u5_mpfi_suffix_off", ("u5", 0.3, 0.1), {"suffix_rule": "off"}), ("u5_mpfi_head_tail", ("u5", 0.3, 0.1), {"suffix_rule": "head_tail"}), ("u5_mpfi_all_partners", ("u5", 0.3, 0.1), {"partners": "all"}),
    ("u5_mpfi_order_sup", ("u5", 0.3, 0.1), {"order_by": "sup"}), ("u5_mpfi_order_psup", ("u5", 0.3, 0.1), {"order_by": "psup"}), ("u5_mpfi_order_desc", ("u5", 0.3, 0.1), {"order_by": "esup_desc"}),
    ("u5_mpfi_levelwise", ("u5", 0.3, 0.1), {"algorithm": "levelwise", "bounds": "upper"}), ("u1_mpfi_levelwise", ("u1", 0.08, 0.1), {"algorithm": "levelwise", "bounds": "upper", "engine": "frontier"}), ("u5_mpfi_intuitive", ("u5", 0.3, 0.1), {"algorithm": "levelwise", "bounds": "none"}),
    ("u5_mpfi_topdown", ("u5", 0.3, 0.1), {"algorithm": "top_down", "bounds": "upper"}), ("u4_mpfi_topdown", ("u4", 0.3, 0.1), {"algorithm": "top_down", "bounds": "upper"}), ("u7k8_mpfi_topdown", ("u7k8", 0.13, 0.1), {"algorithm": "top_down", "bounds": "upper"}),
    ("u5_mpfi_bruteforce", ("u5", 0.3, 0.1), {"algorithm": "brute_force"}),
):
    _add(_name, _mpfi(*_args, **_kw), mpfi_sql(*_args))
for _name, _args, _depth, _engine in (("u3_mpfi_local", ("u3", 0.3, 0.9), 3, "local"), ("u8_mpfi", ("u8", 0.3, 0.9), 8, "auto"), ("u9_mpfi", ("u9", 0.7, 0.9), 8, "auto"), ("u10_mpfi", ("u10", 0.002, 0.1), 2, "auto"), ("u7_mpfi", ("u7", 0.27, 0.9), 3, "auto"), ("u7_mpfi_frontier", ("u7", 0.3, 0.9), 3, "frontier")):
    _add(_name, _mpfi(*_args, _engine), _level_mpfi(*_args, _depth))
_add("u5_mpfi_tuple_model", lambda s, d: flat(miners.mine(tuple_events(s, d), MiningParams(min_sup_rel=0.2, tau=0.1), "local", "top_down", True).mpfi), mpfi_sql("u5", 0.2, 0.1, "tuple"))
_EXACT = f"WITH RECURSIVE ut AS (SELECT tid, item, 1.0 AS p FROM ({UT['u1']})), total AS (SELECT count(DISTINCT tid) AS n FROM ut), {_SETS.format(combined='1.0')}, dist AS (SELECT s, count(*) AS sup FROM sets GROUP BY s)"
_exact = lambda s, d: UncertainDB(_load("u1")(s, d).df.withColumn("p", F.lit(1.0)))
_add("u1_exact_maximal", lambda s, d: flat(miners.mine(_exact(s, d), MiningParams(min_sup_rel=0.2)).mpfi), _maximal(_EXACT, f"sup >= {_lam(0.2)}"))
_add("u1_exact_closed", lambda s, d: flat(coverage.closed_only(miners.expected_frequent(x := _exact(s, d), 0.05 * x.n)).select("itemset", "sup")), f"{_EXACT}, f AS (SELECT s, sup FROM dist, total WHERE sup >= 0.05 * n) SELECT array_to_string(s, '|') AS itemset, sup FROM f a WHERE NOT EXISTS (SELECT 1 FROM f b WHERE b.sup = a.sup AND len(b.s) > len(a.s) AND list_has_all(b.s, a.s))")


def _answers(spark: SparkSession, sf_dir: str) -> DataFrame:
    udb = _load("u5")(spark, sf_dir)
    return flat(coverage.covers(miners.mine(udb, MiningParams(min_sup_rel=0.3)).mpfi, _all_sets(udb, spark)))


_add("u5_subset_answer", _answers, f"{_pmf_sets(UT['u5'])} SELECT array_to_string(s, '|') AS itemset, {_tail(_lam(0.3))} > 0.1 AS frequent FROM dist, total")
_add("u5_tree", lambda s, d: flat(miners.mine(_load("u5")(s, d), MiningParams(min_sup_rel=0.3), "local", "brute_force").tree.select("itemset", F.col("depth").cast("long").alias("depth"), "sup", "esup", "lb", "ub", "tail")), f"{_pmf_sets(UT['u5'])} SELECT array_to_string(s, '|') AS itemset, len(s) AS depth, sup, round(esup, 6) AS esup, round({_lb(0.1)}, 6) AS lb, round({_ub(0.1)}, 6) AS ub, round({_tail(_lam(0.3))}, 6) AS tail FROM dist, total")
_RANKS = "ranks AS (SELECT s[1] AS item, row_number() OVER (ORDER BY round(esup, 9), s[1]) AS r FROM dist WHERE len(s) = 1)"
_add("u5_tree_frequent", lambda s, d: flat(miners.mine(_load("u5")(s, d), MiningParams(min_sup_rel=0.3, keep_tree="frequent"), algorithm="levelwise").tree.select("itemset", F.col("depth").cast("long").alias("depth"), "parent", "last_item", "sup", "esup", "lb", "ub")), f"{_pmf_sets(UT['u5'])}, {_RANKS}, x AS (SELECT s, sup, esup, (SELECT max_by(item, r) FROM ranks WHERE list_contains(s, item)) AS last_item FROM dist, total WHERE {_tail(_lam(0.3))} > 0.1) SELECT array_to_string(s, '|') AS itemset, len(s) AS depth, array_to_string(list_filter(s, lambda i: i <> last_item), '|') AS parent, last_item, sup, round(esup, 6) AS esup, round({_lb(0.1)}, 6) AS lb, round({_ub(0.1)}, 6) AS ub FROM x")
_add("u5_tree_visited", lambda s, d: flat(miners.mine(_load("u5")(s, d), MiningParams(min_sup_rel=0.3)).tree.select("itemset", "depth", "parent", "last_item", "decision")))


def _difference(spark: SparkSession, sf_dir: str) -> DataFrame:
    udb, p = _load("u5")(spark, sf_dir), MiningParams(min_sup_rel=0.3)
    a, b = miners.mine(udb, p).mpfi, miners.mine(udb, p, "local", "top_down").mpfi
    return a.exceptAll(b).unionByName(b.exceptAll(a)).agg(F.count("*").alias("n_different")).crossJoin(a.agg(F.count("*").alias("n_mpfi")))


_add("u5_miner_diff", _difference, f"SELECT 0::BIGINT AS n_different, count(*) AS n_mpfi FROM ({mpfi_sql('u5', 0.3, 0.1)})")
_add("u5_compression", lambda s, d: flat(metrics.compression(miners.frequent(u := _load("u5")(s, d), p := MiningParams(min_sup_rel=0.3)), miners.mine(u, p).mpfi)), f"SELECT a AS n_pfi, b AS n_mpfi, round(a / b, 6) AS ratio FROM (SELECT count(*) AS a FROM ({_pmf_sets(UT['u5'])} SELECT s FROM dist, total WHERE {_tail(_lam(0.3))} > 0.1)), (SELECT count(*) AS b FROM ({mpfi_sql('u5', 0.3, 0.1)}))")
_add("u5_accuracy", lambda s, d: metrics.accuracy(miners.mine(u := _load("u5")(s, d), p := MiningParams(min_sup_rel=0.3)).mpfi, miners.mine(u, p, "local", "brute_force").mpfi), "SELECT 1.0::DOUBLE AS precision, 1.0::DOUBLE AS recall")


# Experiments: one row for each setting.
def _sweep(u: str, settings: list[tuple[float, float, float]]) -> Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        whole, out = _load(u)(spark, sf_dir), None
        for rel, tau, share in settings:
            udb = whole if share == 1 else whole.first(share)
            p = MiningParams(min_sup_rel=rel, tau=tau)
            row = metrics.compression(miners.frequent(udb, p), miners.mine(udb, p).mpfi).select(F.lit(rel).alias("min_sup_rel"), F.lit(tau).alias("tau"), F.lit(share).alias("share"), "n_pfi", "n_mpfi")
            out = row if out is None else out.unionByName(row)
        return out

    return query


def _sweep_sql(u: str, settings: list[tuple[float, float, float]]) -> str:
    parts = []
    for rel, tau, share in settings:
        ut = UT[u]
        if share < 1:
            ut = f"SELECT * FROM ({ut}) SEMI JOIN (SELECT DISTINCT tid FROM ({ut}) ORDER BY tid LIMIT (SELECT greatest(1, CAST(floor(count(DISTINCT tid) * {share!r}) AS BIGINT)) FROM ({ut}))) USING (tid)"
        if u in ("u1", "u6"):
            cte, cond = _charfn_sets(ut, _lam(rel)), f"tail > {tau!r}"
        else:
            cte, cond = _pmf_sets(ut), f"{_tail(_lam(rel))} > {tau!r}"
        head = f"{rel!r}::DOUBLE AS min_sup_rel, {tau!r}::DOUBLE AS tau, {share!r}::DOUBLE AS share"
        parts.append(f"SELECT {head}, (SELECT count(*) FROM ({cte} SELECT s FROM dist, total WHERE {cond})) AS n_pfi, (SELECT count(*) FROM ({_maximal(cte, cond)})) AS n_mpfi")
    return " UNION ALL ".join(parts)


for _name, _u, _settings in (
    ("u5_minsup_sweep", "u5", [(r, 0.9, 1.0) for r in (0.6, 0.5, 0.35, 0.3)]),
    ("u5_tau_sweep", "u5", [(0.3, t, 1.0) for t in (1e-5, 1e-4, 1e-3, 1e-2, 1e-1, 0.5, 0.9)]),
    ("u6_size_sweep", "u6", [(0.1, 0.9, s) for s in (0.0625, 0.125, 0.25, 0.5, 1.0)]),
    ("u4_minsup_sweep", "u4", [(r, 0.9, 1.0) for r in (0.7, 0.55, 0.4, 0.3)]),
):
    _add(_name, _sweep(_u, _settings), _sweep_sql(_u, _settings))


def _cost_sweep(u: str, settings: list[tuple[float, float, float]], names: tuple[str, ...] = tuple(metrics.ALGORITHMS)) -> Query:
    return lambda spark, sf_dir: metrics.cost_table(spark, _load(u)(spark, sf_dir), settings, MiningParams(min_sup=1, max_candidates=20_000), names)


for _name, _u, _settings in (
    ("u5_minsup_costs", "u5", [(r, 0.9, 1.0) for r in (0.6, 0.5, 0.35, 0.3)]),
    ("u5_tau_costs", "u5", [(0.3, t, 1.0) for t in (1e-5, 1e-3, 1e-1, 0.9)]),
    ("u6_size_costs", "u6", [(0.1, 0.9, s) for s in (0.0625, 0.25, 1.0)]),
    ("u7k8_minsup_costs", "u7k8", [(r, 0.9, 1.0) for r in (0.4, 0.26, 0.13, 0.07)]),
):
    _add(_name, _cost_sweep(_u, _settings))


def _levelwise_costs_sql(u: str, settings: list[tuple[float, float, float]]) -> str:
    """Candidates of the level-wise baseline are single items and itemsets all of whose subsets of one item less are frequent; it computes the
    distribution of those that pass the count and the upper end of the range."""
    parts = []
    for rel, tau, share in settings:
        lam = _lam(rel)
        parts.append(f"""SELECT {rel!r}::DOUBLE AS min_sup_rel, {tau!r}::DOUBLE AS tau, {share!r}::DOUBLE AS share, 'levelwise' AS algorithm, true AS finished, * FROM ({_pmf_sets(UT[u])},
          f AS (SELECT s FROM dist, total WHERE {_tail(lam)} > {tau!r}),
          c AS (SELECT s, sup, esup FROM dist a WHERE len(s) = 1 OR (SELECT count(*) FROM f b WHERE len(b.s) = len(a.s) - 1 AND list_has_all(a.s, b.s)) = len(a.s))
          SELECT count(*) AS nodes, count(*) FILTER ({_decision(lam, tau, 'upper')} = 'UNDECIDED') AS exact_calls, (SELECT count(*) FROM f a WHERE NOT EXISTS (SELECT 1 FROM f b WHERE len(b.s) > len(a.s) AND list_has_all(b.s, a.s))) AS maximal FROM c, total)""")
    return " UNION ALL ".join(parts)


_SOME = [(r, 0.9, 1.0) for r in (0.6, 0.35, 0.3)]
_add("u5_levelwise_costs", lambda s, d: _cost_sweep("u5", _SOME, ("levelwise",))(s, d).drop("model_bytes"), _levelwise_costs_sql("u5", _SOME))


def _order_costs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nodes and exact computations of the depth-first miner by item order."""
    out = []
    for u, rel in (("u5", 0.3), ("u4", 0.3), ("u8", 0.3)):
        udb = _load(u)(spark, sf_dir)
        for by in ("esup", "sup", "psup", "esup_desc", "label"):
            got = metrics.run_costs(udb, MiningParams(min_sup_rel=rel, tau=0.1, order_by=by), "range_pruned")
            out.append((u, by, *(int(got[c]) for c in metrics.COUNTERS)))
    return spark.createDataFrame(out, "workload string, order_by string, " + ", ".join(f"{c} long" for c in metrics.COUNTERS))


_add("order_costs", _order_costs)


def _costs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counters of the miner and the baselines on one setting."""
    udb, out = _load("u7k8")(spark, sf_dir), None
    for name, algorithm, kw in (("range_pruned", "depth_first", {}), ("one_bound_levelwise", "levelwise", {"bounds": "upper"}), ("intuitive", "levelwise", {"bounds": "none"}), ("top_down", "top_down", {"bounds": "upper"})):
        m = miners.mine(udb, MiningParams(min_sup_rel=0.13, tau=0.1, **kw), "local", algorithm).metrics.where("counter <> 'wall_s'").withColumn("algorithm", F.lit(name))
        out = m if out is None else out.unionByName(m)
    return out.groupBy("counter").pivot("algorithm", ["range_pruned", "one_bound_levelwise", "intuitive", "top_down"]).agg(F.first("value"))


_add("u7k8_costs", _costs)

# Monitoring: the hours of the day, in each of which an event is of a type with the type's share of that hour's events.
_MONITOR_UT = "SELECT tid, item, c / sum(c) OVER (PARTITION BY tid) AS p FROM (SELECT CAST(hour(ts) AS BIGINT) AS tid, event_type AS item, count(*) AS c FROM events GROUP BY ALL)"


def _monitor(spark: SparkSession, sf_dir: str) -> UncertainDB:
    counts = workloads.table(spark, sf_dir, "events").groupBy(F.hour("ts").cast("long").alias("tid"), F.col("event_type").alias("item")).agg(F.count("*").alias("c"))
    return UncertainDB(counts.withColumn("p", F.col("c") / F.sum("c").over(Window.partitionBy("tid"))))


def _f1_pmf(spark: SparkSession, sf_dir: str) -> DataFrame:
    udb = _monitor(spark, sf_dir)
    sets = _all_sets(udb, spark)
    dist = stats.distributed_pmf(stats.memberships(udb, sets), "cand_id").join(sets, "cand_id")
    return flat(dist.select("itemset", F.posexplode("pmf").alias("k", "q")).select("itemset", F.col("k").cast("long").alias("k"), "q"))


_add("f1_pmf", _f1_pmf, f"{_pmf_sets(_MONITOR_UT)} SELECT array_to_string(s, '|') AS itemset, i AS k, round(pmf[i + 1], 6) AS q FROM dist, LATERAL (SELECT unnest(range(0, len(pmf))) AS i)")
for _l, _t in ((1, 0.1), (1, 0.5), (2, 0.1)):
    _add(f"f1_mpfi_{_l}_{_t:g}".replace(".", ""), lambda s, d, l=_l, t=_t: flat(miners.mine(_monitor(s, d), MiningParams(min_sup=l, tau=t)).mpfi), _maximal(_pmf_sets(_MONITOR_UT), f"{_tail(str(_l))} > {_t!r}"))

# The worked example.
EXAMPLE = [(1, "A", 0.5), (1, "D", 1.0), (2, "B", 0.1), (2, "D", 0.2), (3, "C", 0.9), (3, "D", 0.8), (3, "E", 0.6), (4, "A", 0.8), (4, "B", 0.8), (4, "C", 0.7), (4, "D", 0.8), (4, "E", 1.0), (5, "A", 0.6), (5, "B", 0.7), (5, "C", 0.8), (5, "D", 0.6), (5, "E", 1.0), (6, "B", 1.0), (6, "C", 0.4), (6, "E", 0.8)]


def example(spark: SparkSession) -> UncertainDB:
    return UncertainDB(spark.createDataFrame(EXAMPLE, "tid long, item string, p double"))


# The same on a given table: the months of the year, by the share of settled orders of each priority.
_MONTHS_UT = "SELECT CAST(month(o_orderdate) AS BIGINT) AS tid, o_orderpriority AS item, count(*) FILTER (o_orderstatus = 'F') / count(*) AS p FROM orders GROUP BY ALL HAVING count(*) FILTER (o_orderstatus = 'F') > 0"


def _months(spark: SparkSession, sf_dir: str) -> UncertainDB:
    settled = F.count(F.when(F.col("o_orderstatus") == "F", 1))
    rows = workloads.table(spark, sf_dir, "orders").groupBy(F.month("o_orderdate").cast("long").alias("tid"), F.col("o_orderpriority").alias("item")).agg((settled / F.count("*")).alias("p"))
    return UncertainDB(rows.where("p > 0"))


_add("f2_mpfi", lambda s, d: flat(miners.mine(_months(s, d), MiningParams(min_sup=3)).mpfi), _maximal(_pmf_sets(_MONTHS_UT), f"{_tail('3')} > 0.1"))
_add("f2_bounds", lambda s, d: flat(stats.expected_support(x := _months(s, d), _all_sets(x, s)).where("sup > 0").withColumn("lb", bounds.lower("esup", 0.1)).withColumn("ub", bounds.upper("esup", 0.1))), f"{_pmf_sets(_MONTHS_UT)} SELECT array_to_string(s, '|') AS itemset, sup, round(esup, 6) AS esup, round({_lb(0.1)}, 6) AS lb, round({_ub(0.1)}, 6) AS ub FROM dist")
_add("f2_psup", lambda s, d: flat(stats.prob_support(x := _months(s, d), _all_sets(x, s), 0.1).where("psup > 0")), f"{_pmf_sets(_MONTHS_UT)} SELECT array_to_string(s, '|') AS itemset, {_PSUP.format(tau=0.1)} AS psup FROM dist WHERE {_PSUP.format(tau=0.1)} > 0")


# Windows, grouping, joins.
def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.table(spark, sf_dir, "events")


def _window_sql(start: str, src: str = "events") -> str:
    return f"WITH w AS (SELECT {start} AS start, event_type, count(*) AS sup, sum(value / (value + 50)) AS esup FROM {src} GROUP BY ALL) SELECT strftime(start, '%Y-%m-%d %H:%M:%S') AS start, event_type, sup, round(esup, 6) AS esup, round({_lb(0.1)}, 6) AS lb, round({_ub(0.1)}, 6) AS ub, {_decision('10', 0.1)} AS decision FROM w"


_shown = lambda df: flat(df.withColumn("start", F.date_format("start", "yyyy-MM-dd HH:mm:ss")))
_add("u6_window_esup", lambda s, d: _shown(windows.window_esup(_events(s, d), "1 day")), _window_sql("date_trunc('day', ts)"))
_add("u6_sliding_esup", lambda s, d: _shown(windows.window_esup(_events(s, d), "2 days", "1 day")), _window_sql("start", "(SELECT date_trunc('day', ts) - INTERVAL (k) DAY AS start, event_type, value FROM events, range(0, 2) r(k))"))
_add("u6_session_esup", lambda s, d: _shown(windows.window_esup(_events(s, d), session="6 hours")), _window_sql("start", "(SELECT event_type, value, min(ts) OVER (PARTITION BY event_type, g) AS start FROM (SELECT *, sum(new) OVER (PARTITION BY event_type ORDER BY ts, event_id) AS g FROM (SELECT *, CASE WHEN ts >= lag(ts) OVER (PARTITION BY event_type ORDER BY ts, event_id) + INTERVAL 6 HOUR THEN 1 ELSE 0 END AS new FROM events)))"))


_add("u6_closed_windows", lambda s, d: _shown(windows.closed_windows(_events(s, d), "1 day")), "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, user_id AS tid, event_type AS item, round(max(value) / (max(value) + 50), 6) AS p FROM events GROUP BY date_trunc('day', ts), user_id, event_type HAVING max(value) > 0")
_add("u6_joined_items", lambda s, d: flat(windows.with_items(_events(s, d), s.createDataFrame([("click", 0.5), ("view", 0.25), ("purchase", 1.0)], "event_type string, weight double")).groupBy("event_type").agg(F.count("*").alias("n"), F.sum("weight").alias("weight"))), "SELECT event_type, count(*) AS n, round(sum(weight), 6) AS weight FROM events JOIN (VALUES ('click', 0.5::DOUBLE), ('view', 0.25), ('purchase', 1.0)) v(event_type, weight) USING (event_type) GROUP BY event_type")


def _by_region(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = lambda n: workloads.table(spark, sf_dir, n)
    place = t("customer").join(t("nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(t("region"), F.col("n_regionkey") == F.col("r_regionkey")).select(F.col("c_custkey").alias("tid"), "r_name", "c_mktsegment")
    return _load("u3")(spark, sf_dir).df.join(place, "tid")


_REGION = f"(SELECT u.*, r_name, c_mktsegment FROM ({UT['u3']}) u JOIN customer ON tid = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)"
_agg = lambda g: flat(g.agg(F.count("*").alias("sup"), F.sum("p").alias("esup")))
for _name, _how in (("rollup", "ROLLUP (r_name, c_mktsegment)"), ("cube", "CUBE (r_name, c_mktsegment)")):
    _add(f"u3_region_{_name}", lambda s, d, n=_name: _agg(getattr(_by_region(s, d), n)("r_name", "c_mktsegment")), f"SELECT r_name, c_mktsegment, count(*) AS sup, round(sum(p), 6) AS esup FROM {_REGION} GROUP BY {_how}")


def _grouping_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    _by_region(spark, sf_dir).createOrReplaceTempView("umine_region")
    return flat(spark.sql("SELECT r_name, item, count(*) AS sup, sum(p) AS esup FROM umine_region GROUP BY GROUPING SETS ((r_name), (item))"))


_add("u3_grouping_sets", _grouping_sets, f"SELECT r_name, item, count(*) AS sup, round(sum(p), 6) AS esup FROM {_REGION} GROUP BY GROUPING SETS ((r_name), (item))")
_add("u3_topk_pairs", lambda s, d: flat(stats.pair_stats(_load("u3")(s, d)).drop("var")).orderBy(F.desc("esup"), "a", "b").limit(20), f"WITH ut AS ({UT['u3']}) SELECT a, b, sup, round(esup, 6) AS esup FROM ({_PAIRS}) ORDER BY round(esup, 6) DESC, a, b LIMIT 20")
_by_a = lambda: Window.partitionBy("a").orderBy(F.desc("esup"), "b")
_add("u3_rank_pairs", lambda s, d: flat(stats.pair_stats(_load("u3")(s, d))).select("a", "b", "esup", F.row_number().over(_by_a()).alias("rn"), F.round(F.col("esup") - F.lag("esup").over(_by_a()), 6).alias("step"), F.ntile(4).over(_by_a()).alias("quarter")), f"WITH ut AS ({UT['u3']}), x AS (SELECT a, b, round(esup, 6) AS esup FROM ({_PAIRS})) SELECT a, b, esup, row_number() OVER w AS rn, round(esup - lag(esup) OVER w, 6) AS step, ntile(4) OVER w AS quarter FROM x WINDOW w AS (PARTITION BY a ORDER BY esup DESC, b)")
_add("u13_anti", lambda s, d: workloads.table(s, d, "documents").join(workloads.table(s, d, "labels"), "doc_id", "left_anti").groupBy("lang").count().withColumnRenamed("count", "n"), "SELECT lang, count(*) AS n FROM documents ANTI JOIN labels USING (doc_id) GROUP BY lang")


def _udtf(spark: SparkSession, sf_dir: str) -> DataFrame:
    sql_functions.register(spark)
    udb = _load("u5")(spark, sf_dir)
    lam = _lam_of(udb, 0.3)
    udb.df.agg(F.collect_list("tid").alias("t"), F.collect_list("item").alias("i"), F.collect_list("p").alias("p")).createOrReplaceTempView("umine_group")
    return flat(spark.sql(f"SELECT m.itemset, size(m.itemset) AS size FROM umine_group, LATERAL mine_maximal(t, i, p, {lam}, 0.1D) m"))


_add("u5_udtf_mine", _udtf, mpfi_sql("u5", 0.3, 0.1))


def _sql_bounds(spark: SparkSession, sf_dir: str) -> DataFrame:
    sql_functions.register(spark)
    stats.item_stats(_load("u1")(spark, sf_dir)).createOrReplaceTempView("umine_stats")
    return flat(spark.sql("SELECT item, chernoff_lower(esup, 0.1D) AS lb, chernoff_upper(esup, 0.1D) AS ub FROM umine_stats"))


_add("u1_bounds_sql", _sql_bounds, ORACLES["u1_bounds_items"])
#: Fixed values of the published table of data sets: name, transactions, items, least, mean and greatest length, mean and variance of the probabilities.
_TABLE2 = (("t25i15", 320_002, 994, 1, 26, 67, 0.87, 0.27), ("t40i10", 100_000, 1_000, 4, 39, 77, 0.79, 0.61), ("kosarak", 990_002, 41_270, 1, 8, 2_498, 0.5, 0.28), ("accidents", 340_183, 468, 18, 33, 51, 0.5, 0.58), ("connect4", 67_557, 129, 43, 43, 43, 0.78, 0.65))


def synthetic(spark: SparkSession, sf_dir: str, name: str, force: str = "clip", skew: float = 1.0) -> UncertainDB:
    """A stand-in of a published data set at the scale of the given tables (orders hold 1.5 million rows at scale 1), with as many transactions at
    least as let nearly every item occur. The published figures say nothing of how unevenly items occur: ``skew``."""
    scale = min(1.0, workloads.table(spark, sf_dir, "orders").count() / 1_500_000)
    _, n, items, low, length, high, mean, var = next(t for t in _TABLE2 if t[0] == name)
    return io.synth(spark, min(n, max(int(n * scale), 5 * items // length)), items, length, mean, var, force=force, min_len=low, max_len=high, skew=skew)


def _synth(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for name, *_ in _TABLE2:
        for force in ("clip", "redraw"):
            row = metrics.profile(synthetic(spark, sf_dir, name, force)).select(F.lit(name).alias("dataset"), F.lit(force).alias("force"), "*")
            out = row if out is None else out.unionByName(row)
    return flat(out)


_add("synth_profile", _synth)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return QUERIES["u5_mpfi_local"](spark, sf_dir)


