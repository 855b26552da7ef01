"""URL filters with dated lists (DataFrame functions only).

Dated entries (a pattern is listed or delisted at a time) become validity intervals, from each listing to the next entry of
the pattern. An as-of join evaluates every capture against the entries active when it was fetched. Patterns are hosts
(which cover their subdomains) or a host and the first segment of a path; a capture has one key for each of them, so the
join is an equality with a time condition. Captures are first reduced to distinct (key, time) pairs per salt.

Edge cases: a null or malformed URL has no host, and a null time no active entries: such captures pass; entries without a
pattern or time are ignored; of entries of one pattern at one time the delisting comes last; an empty list blocks nothing;
repeated captures each get a row; extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

SALTS = 32
BROADCAST_ROWS = 50_000


def host_of(url: Column | str) -> Column:
    """Lower-case host of an absolute URL, without user, port and trailing dot; null if there is none."""
    host = F.rtrim(F.lower(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.\-]*://(?:[^/?#@]*@)?([^/?#:@]+)", 1)), F.lit("."))
    return F.when(F.length(host) > 0, host)


def segment_of(url: Column | str) -> Column:
    """First segment of the path, null if empty."""
    seg = F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.\-]*://[^/?#]*/([^/?#]+)", 1)
    return F.when(F.length(seg) > 0, seg)


def keys_of(host: Column, segment: Column) -> Column:
    """Patterns that can cover a capture: the host, its parents of two labels or more, and host/segment."""
    labels = F.split(host, r"\.")
    n = F.size(labels)
    up = F.transform(F.sequence(F.lit(1), F.greatest(F.lit(1), n - 1)), lambda i: F.array_join(F.slice(labels, i, n), "."))
    return F.array_distinct(F.when(segment.isNotNull(), F.array_append(up, F.concat(host, F.lit("/"), segment))).otherwise(up))


def intervals(entries: DataFrame, pattern: str = "pattern", listed: str = "listed", at: str = "at") -> DataFrame:
    """(pattern, since, until): times at which a pattern is listed; ``until`` null for ever, ends exclusive.

    Entries of one pattern and time are one (delisted if any of them is, or has no value) before the window, by partial aggregates."""
    own = entries.select(F.lower(F.col(pattern)).alias("pattern"), F.coalesce(F.col(listed), F.lit(False)).alias("listed"), F.col(at).alias("since")).where("pattern is not null and since is not null")
    own = own.groupBy("pattern", "since").agg(F.min("listed").alias("listed"))
    by = Window.partitionBy("pattern").orderBy("since")
    return own.withColumn("until", F.lead("since").over(by)).where("listed").select("pattern", "since", "until")


def filter_captures(captures: DataFrame, entries: DataFrame, id_col: str = "page_id", url_col: str = "url", at_col: str = "fetched") -> DataFrame:
    """(page_id, host, fetched, n_active, rule, listed_since, blocked) for every capture; ``rule`` is the longest active pattern."""
    own = captures.select(F.col(id_col).alias("page_id"), F.col(url_col).alias("url"), F.col(at_col).alias("fetched"))
    own = own.select("page_id", "fetched", host_of("url").alias("host"), segment_of("url").alias("segment"))
    valid = intervals(entries)
    small = valid.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS
    # The distinct questions of one salt, so that a host with a third of all captures is many small groups.
    asked = own.where("host is not null and fetched is not null").select("host", F.lower("segment").alias("segment"), "fetched", F.pmod(F.xxhash64("page_id"), F.lit(SALTS)).alias("salt")).distinct()
    keys = asked.withColumn("pattern", F.explode(keys_of(F.col("host"), F.col("segment"))))
    if small:
        hit = keys.join(F.broadcast(valid), "pattern")
    else:
        hit = keys.join(valid.withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(SALTS - 1).cast("long")))), ["pattern", "salt"])
    hit = hit.where("since <= fetched and (until is null or fetched < until)")
    best = hit.groupBy("host", "segment", "fetched", "salt").agg(F.count("*").alias("n_active"), F.max(F.struct(F.length("pattern").alias("l"), "pattern", "since")).alias("b"))
    answers = best.select(F.col("host").alias("h"), F.col("segment").alias("s"), F.col("fetched").alias("f"), F.col("salt").alias("k"), "n_active", F.col("b.pattern").alias("rule"), F.col("b.since").alias("listed_since"))
    same = (F.col("host") == F.col("h")) & F.lower("segment").eqNullSafe(F.col("s")) & (F.col("fetched") == F.col("f")) & (F.pmod(F.xxhash64("page_id"), F.lit(SALTS)) == F.col("k"))
    out = own.join(answers, same, "left")
    return out.select("page_id", "host", "fetched", F.coalesce("n_active", F.lit(0)).cast("long").alias("n_active"), "rule", "listed_since", F.col("rule").isNotNull().alias("blocked"))
