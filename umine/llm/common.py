"""Shared parts: checkpoints, vectorised text units, connected components."""

from __future__ import annotations

import contextlib
import ctypes
import gc
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..store import cut, shared_folder  # noqa: F401  also for the operators

U = np.uint64
MISSING_ID = np.iinfo(np.int64).min  # a null id sorts before every other one


def only_in(df: DataFrame, ids: DataFrame, key: str, limit: int = 1_000_000) -> DataFrame:
    """Rows of ``df`` whose ``key`` occurs in ``ids``: broadcast if the counted ids are at most ``limit``, else a shuffled semi-join."""
    small = ids.limit(limit + 1).count() <= limit
    return df.join(F.broadcast(ids) if small else ids, key, "left_semi")


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


#: Rows of texts in an Arrow batch: bounds what one batch holds in the JVM and in a worker.
BATCH_ROWS = 1_000


def small_batches(spark: SparkSession) -> None:
    """Batches of at most BATCH_ROWS rows, whose texts may be long (a setting of the running session)."""
    if not 0 < int(spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")) <= BATCH_ROWS:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(BATCH_ROWS))


_CACHES: dict[str, Callable[[], None]] = {}


def only_cache(owner: str, clear: Callable[[], None]) -> None:
    """One large cache in a worker process at a time: the other owners' are cleared, since workers live on between jobs, and what that
    and the work before left free goes back to the system."""
    if owner not in _CACHES:
        while _CACHES:
            _CACHES.popitem()[1]()
        _CACHES[owner] = clear
        give_back()


def give_back() -> None:
    """Returns freed memory to the system; the C library and Arrow keep much of it otherwise."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(AttributeError, OSError, TypeError):  # not every C library has it
        ctypes.CDLL(None).malloc_trim(0)


# --- text as numpy arrays -------------------------------------------------------------------------------------------

#: The delimiters of words, 0x20 and 0x09 to 0x0D.
DELIMITERS = (0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D)
IS_WORD = np.ones(256, bool)
IS_WORD[list(DELIMITERS)] = False
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser of 64-bit integers (xor-shift and multiply)."""
    x = x ^ (x >> U(33))
    x *= U(0xFF51AFD7ED558CCD)
    x ^= x >> U(33)
    x *= U(0xC4CEB9FE1A85EC53)
    x ^= x >> U(33)
    return x


#: Two independent hash families, each with a value for every byte and an odd base, which has an inverse modulo 2**64.
BYTE_VALUES = mix(np.arange(1, 257, dtype=U) * U(0x9E3779B97F4A7C15))
MORE_VALUES = mix(np.arange(1, 257, dtype=U) * U(0xD1342543DE82EF95))
BASES = (0x5851F42D4C957F2D, 0xAF251AF3B0F025B5)


class _Powers:
    """Powers of a base and of its inverse, extended as longer texts come."""

    def __init__(self, base: int) -> None:
        self.base = base
        self.up = self.down = np.ones(1, U)

    def get(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.up) <= n:
            size = 1 << max(12, int(n).bit_length())
            for name, base in (("up", self.base), ("down", pow(self.base, -1, 1 << 64))):
                a = np.full(size, U(base), U)
                a[0] = U(1)
                setattr(self, name, np.multiply.accumulate(a))
        return self.up, self.down


POWERS = tuple(map(_Powers, BASES))


class Sequences:
    """Units (bytes or words) of several texts in a row, with hashes of any range in constant time; ``family`` 0 or 1."""

    def __init__(self, values: np.ndarray, offsets: np.ndarray, family: int = 0) -> None:
        self.values, self.offsets, self.n = values, offsets, len(values)
        up, self.down = POWERS[family].get(self.n + 1)
        self.sums = np.zeros(self.n + 1, U)
        np.cumsum(values * up[: self.n], out=self.sums[1:])
        self.doc = np.repeat(np.arange(len(offsets) - 1), np.diff(offsets))

    def hash(self, start: np.ndarray, end: np.ndarray, salt: np.ndarray | int = 0) -> np.ndarray:
        raw = (self.sums[end] - self.sums[start]) * self.down[start]
        return mix(raw + np.asarray(salt).astype(U) * U(0xD6E8FEB86659FD93) + (end - start).astype(U) * U(0xA0761D6478BD642F))


def utf8(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of a string or binary column and the rows' offsets in them, without a copy; nulls are empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
        if isinstance(column, pa.ChunkedArray):
            column = pa.concat_arrays(column.chunks) if column.num_chunks else pa.array([], pa.string())
    if column.null_count:
        column = column.fill_null("" if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) else b"")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offs, data = column.buffers()
    if len(column) == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    offsets = np.frombuffer(offs, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8)[offsets[0] : offsets[-1]] if data is not None and data.size else np.zeros(0, np.uint8)
    return raw, offsets - offsets[0]


def ids_of(column: pa.Array) -> np.ndarray:
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
        if isinstance(column, pa.ChunkedArray):
            column = pa.concat_arrays(column.chunks) if column.num_chunks else pa.array([], pa.int64())
    return column.cast(pa.int64()).fill_null(MISSING_ID).to_numpy(zero_copy_only=False)


def blocks(offsets: np.ndarray, limit: int) -> Iterator[tuple[int, int]]:
    """Row ranges of at most ``limit`` bytes (a longer row is a range of its own)."""
    lo, n = 0, len(offsets) - 1
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + limit, "right")) - 1)
        yield lo, min(hi, n)
        lo = min(hi, n)


def word_spans(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts, ends and, by row, the word offsets; words never cross rows."""
    inside = IS_WORD[data]
    start, end = inside.copy(), inside.copy()
    if len(data):
        start[1:] &= ~inside[:-1]
        end[:-1] &= ~inside[1:]
        first = offsets[:-1][np.diff(offsets) > 0]
        start[first] = inside[first]
        last = first[1:] - 1
        end[last] = inside[last]
    starts, ends = np.flatnonzero(start), np.flatnonzero(end) + 1
    return starts, ends, np.searchsorted(starts, offsets)


def word_values(data: np.ndarray, starts: np.ndarray, family: int = 0) -> np.ndarray:
    """A 64-bit value for each word, of one of two independent families."""
    if not len(starts):
        return np.zeros(0, U)
    up, down = POWERS[family].get(len(data))
    v = (MORE_VALUES if family else BYTE_VALUES)[data]
    v *= up[: len(data)]
    v[~IS_WORD[data]] = U(0)
    return mix(np.add.reduceat(v, starts) * down[starts])


def arrow_of(table: pa.Table | pa.RecordBatch, name: str) -> pa.Array:
    return table.column(table.schema.get_field_index(name))


# --- connected components ---------------------------------------------------------------------------------------------


def _forest(batches):
    """Links of one partition as stars around their least members (union by minimum, path halving)."""
    root: dict[int, int] = {}

    def find(x: int) -> int:
        while (p := root.setdefault(x, x)) != x:
            root[x] = x = root.setdefault(p, p)
        return x

    def stars():
        xs = np.fromiter(root, np.int64, len(root))
        tops = np.fromiter(map(find, list(root)), np.int64, len(root))
        keep = xs != tops
        return pa.RecordBatch.from_arrays([pa.array(xs[keep]), pa.array(tops[keep])], ["u", "v"])

    for batch in batches:
        for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            a, b = find(a), find(b)
            if a != b:
                root[max(a, b)] = min(a, b)
        if len(root) > 1_000_000:  # bounds the worker's memory; later rounds join what this splits
            yield stars()
            root.clear()
    if root:
        yield stars()


def components(links: DataFrame, rounds: int = 40) -> DataFrame:
    """(node, component) for every node of ``links`` (two long columns): the least node that it reaches.

    Alternating large and small stars, so a number of rounds that is logarithmic in the longest path. Each partition first
    replaces its links by a spanning forest. Minima are partial aggregates; the joins back on ``u`` are plain inner joins, so a node
    with very many links is split by the engine's skew join.
    """
    a, b = links.columns[:2]
    edges = cut(links.where(F.col(a) != F.col(b)).select(F.col(a).alias("u"), F.col(b).alias("v")).mapInArrow(_forest, "u long, v long").distinct())
    before = None
    for _ in range(rounds):
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").where("v > m").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(least.select("u", F.col("m").alias("v")))
        edges = cut(small.where("u > v").distinct())
        now = edges.agg(F.count("*").alias("n"), F.coalesce(F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")), F.lit(0)).alias("s"), F.count_distinct("u").alias("d")).first()
        if now == before or (now["n"] == now["d"] and not edges.select("u").intersect(edges.select(F.col("v").alias("u"))).limit(1).count()):
            break
        before = now
    else:
        raise RuntimeError("connected components did not settle")
    return edges.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(edges.select(F.col("v").alias("node"), F.col("v").alias("component"))).groupBy("node").agg(F.min("component").alias("component"))


