"""Exact repeats across all documents: bytes by suffixes (``remove_repeated_bytes``), words by fixed blocks (``remove_repeated_words``).

Both follow one plan. Documents are dealt by a hash of their id into chunks of bounded size; each chunk sends compact
fingerprints of its anchors, reduced within the chunk, to buckets by their hash; buckets answer which anchors occur
elsewhere; only around these are longer strings compared. A string that every document holds is one entry for each chunk,
so it is no hot key, and texts are shuffled once.

Anchors are candidates only. Word windows are equal if two independent 64-bit hashes are, made from two independent 64-bit values of
each word (a chunk finds its own windows again by 96 bits of them). Byte strings are compared by their bytes, within one anchor; copies of a whole string (the windows around one place of an anchor) are
told by 64 bits of hash besides the anchor's own, and windows of anchors with very many strings, across their blocks, by 128 bits.

Edge cases: null and empty texts have no units and lose nothing; texts shorter than the least length lose nothing; a null id
sorts before all others; rows with equal ids are rows of one document for "smaller doc_id" (for words, one after the other by the
upper 32 bits of the xxhash64 of their texts); equal rows have equal results; an empty table gives no rows; extra columns are ignored, whatever their names.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import bwt
from .common import U, BYTE_VALUES, IS_WORD, MORE_VALUES, Sequences, arrow_of, blocks, ids_of, mix, partitions, utf8, word_spans, word_values

LOW = U(0xFFFFFFFF)
PART = "chunk long, bucket int, payload binary"


def _pack(*columns: np.ndarray) -> bytes:
    """Equal-length columns as planes of bytes, which compress well when values are sorted or small."""
    return b"".join(c.view(np.uint8).reshape(len(c), -1).T.tobytes() for c in map(np.ascontiguousarray, columns))


def _unpack(payload: bytes, *types: str) -> list[np.ndarray]:
    widths = [np.dtype(t).itemsize for t in types]
    planes = np.frombuffer(payload, np.uint8).reshape(sum(widths), -1)
    out, at = [], 0
    for t, w in zip(types, widths, strict=True):
        out.append(np.ascontiguousarray(planes[at : at + w].T).view(t).ravel())
        at += w
    return out


def _parts(chunk: np.ndarray | int, bucket: np.ndarray | int, *columns: np.ndarray) -> pa.Table:
    """One row for each (chunk, bucket); the columns are sorted by the one of the two that varies."""
    n = len(columns[0])
    by = np.broadcast_to(chunk if isinstance(chunk, np.ndarray) else bucket, n)
    cuts = np.concatenate((np.flatnonzero(np.concatenate(([True], by[1:] != by[:-1]))), [n])) if n else np.zeros(1, np.int64)
    rows = [(lo, hi) for lo, hi in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True)]
    one = lambda x: [int(x[lo]) if isinstance(x, np.ndarray) else int(x) for lo, _ in rows]
    return pa.table([pa.array(one(chunk), pa.int64()), pa.array(one(bucket), pa.int32()), pa.array([_pack(*(c[lo:hi] for c in columns)) for lo, hi in rows], pa.binary())], names=["chunk", "bucket", "payload"])


def _gather(table: pa.Table, *types: str) -> tuple[np.ndarray, list[np.ndarray]]:
    """Of the rows of one bucket: the chunk of each entry, and the columns."""
    chunks = arrow_of(table, "chunk").to_pylist()
    parts = [_unpack(p, *types) for p in arrow_of(table, "payload").to_pylist()]
    return np.repeat(np.array(chunks, np.int64), [len(p[0]) for p in parts]), [np.concatenate([p[i] for p in parts]) for i in range(len(types))]


def _heads(*keys: np.ndarray) -> np.ndarray:
    """Starts of the runs of equal keys."""
    new = np.zeros(len(keys[0]), bool)
    if len(new):
        new[0] = True
    for k in keys:
        new[1:] |= k[1:] != k[:-1]
    return np.flatnonzero(new)


def _after(heads: np.ndarray, *place: np.ndarray) -> np.ndarray:
    """Which rows, of runs in the order of their places, are at a later place than the first of their run."""
    out = np.zeros(len(place[0]), bool)
    for x in place:
        out |= x != _spread(heads, x[heads], len(x))
    return out


def _spread(heads: np.ndarray, values: np.ndarray, n: int) -> np.ndarray:
    return np.repeat(values, np.diff(np.append(heads, n)))


class _Chunk:
    """The documents of one chunk, sorted by id, then by the hash of their text (``th``: its upper half)."""

    def __init__(self, table: pa.Table) -> None:
        self.chunk = int(arrow_of(table, "chunk")[0].as_py())
        ids, th = ids_of(arrow_of(table, "doc_id")), ids_of(arrow_of(table, "th"))
        order = np.lexsort((th, ids))
        self.ids, self.th, self.id_column = ids[order], (th[order] >> 32).astype(np.int32), arrow_of(table, "doc_id").take(pa.array(order))
        self.data, self.offsets = utf8(arrow_of(table, "text").take(pa.array(order)))


# --- anchors ----------------------------------------------------------------------------------------------------------


def _slide(x: np.ndarray, width: int) -> np.ndarray:
    """Minimum of each ``width`` neighbours, by doubling."""
    span, m = 1, x
    while span * 2 <= width:
        m = np.minimum(m[:-span], m[span:])
        span *= 2
    rest = width - span
    return np.minimum(m[:-rest], m[rest:]) if rest else m


_ODD = mix(np.arange(2001, 2033, dtype=U) * U(0x9E3779B97F4A7C15)) | U(1)


def _stir(x: np.ndarray, y: np.ndarray | int, k: int) -> np.ndarray:
    """``x`` with ``y`` folded in, in place."""
    x ^= x >> U(32)
    x *= _ODD[2 * k]
    x += y * _ODD[2 * k + 1]
    return x


class Bytes:
    """Anchors of byte windows: of each window of ``window`` bytes its substring of 20 bytes with the least hash.

    A run of windows with one anchor is one string, from the first window's start to the last one's end.
    """

    k = 20

    def __init__(self, window: int) -> None:
        self.window = window

    def anchors(self, c: _Chunk) -> dict[str, np.ndarray]:
        """By string: places of its anchor, start and end among the chunk's bytes, row, the anchor's hash and the string's."""
        names = ("at", "start", "end", "row", "key", "whole")
        out: list[list[np.ndarray]] = [[np.zeros(0, U if n in ("key", "whole") else np.int64)] for n in names]
        k, w = self.k, self.window
        for lo, hi in blocks(c.offsets, 1 << 18):
            base = int(c.offsets[lo])
            offs = c.offsets[lo : hi + 1] - base
            data = c.data[base : base + int(offs[-1])]
            n = len(data) - w + 1
            if n < 1:
                continue
            two = data[:-1] | data[1:].astype(np.uint16) << np.uint16(8)
            four = two[:-2] | two[2:].astype(np.uint32) << np.uint32(16)
            eight = four[:-4] | four[4:].astype(U) << U(32)
            p = len(data) - k + 1
            h = _stir(_stir(eight[:p] * _ODD[0], eight[8 : 8 + p], 1), four[16 : 16 + p], 2)
            h ^= h >> U(29)
            h *= _ODD[6]
            packed = h & ~LOW
            packed |= np.arange(p, dtype=U)
            fits = np.ones(n, bool)
            for e in offs[1:-1].tolist():  # no window crosses the end of a document
                fits[max(0, e - w + 1) : e] = False
            places = np.flatnonzero(fits)
            if not len(places):
                continue
            at = (_slide(packed, w - k + 1)[places] & LOW).astype(np.int64)
            first = _heads(at)
            last = np.append(first[1:], len(at)) - 1
            at, start, end = at[first], places[first], places[last] + w
            size = end - start
            whole = _stir((size | (at - start) << 32).astype(U) * _ODD[8], eight[end - 8], 5)
            for j in range(0, int(size.max()) - 7, 8):
                inside = np.minimum(start + j, end - 8)  # the last eight bytes again where the string is over
                whole = _stir(whole, eight[inside], 6 + j // 8 % 8)
            for x, y in zip(out, (at + base, start + base, end + base, np.searchsorted(offs, at, "right") - 1 + lo, h[at], mix(whole)), strict=True):
                x.append(y)
        return {n: np.concatenate(x) for n, x in zip(names, out, strict=True)}


class Words:
    """Units and block anchors of word windows: every block of ``k`` words from a document's start on is indexed, every rolling one probes."""

    def __init__(self, window: int, k: int = 0) -> None:
        self.window, self.k = window, k or window // 2

    def units(self, c: _Chunk, families: int = 2) -> tuple[np.ndarray, np.ndarray, list[np.ndarray], np.ndarray]:
        """Starts, ends, values of the words (by family) and the rows' word offsets."""
        parts, at = [], [np.zeros(1, np.int64)]
        for lo, hi in blocks(c.offsets, 1 << 20):
            base = int(c.offsets[lo])
            offs = c.offsets[lo : hi + 1] - base
            data = c.data[base : base + int(offs[-1])]
            starts, ends, rows = word_spans(data, offs)
            parts.append((starts + base, ends + base, *(word_values(data, starts, f) for f in range(families))))
            at.append(rows[1:] + at[-1][-1])
        columns = [np.concatenate([p[i] for p in parts]) if parts else np.zeros(0, np.int64 if i < 2 else U) for i in range(2 + families)]
        return columns[0], columns[1], columns[2:], np.concatenate(at)

    def probes(self, seq: Sequences) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Positions and keys of all rolling blocks, and whether each is an indexed one."""
        start, end = seq.offsets[:-1][seq.doc], seq.offsets[1:][seq.doc]
        p = np.flatnonzero((np.arange(seq.n) + self.k <= end) & (end - start >= self.window))
        return p, seq.hash(p, p + self.k), (p - start[p]) % self.k == 0

    def windows(self, seq: Sequences, among: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
        end = seq.offsets[1:][seq.doc]
        fits = np.arange(seq.n) + self.window <= end
        p = np.flatnonzero(fits if among is None else fits & among)
        return p, seq.hash(p, p + self.window)


def _bucket(key: np.ndarray, buckets: int) -> np.ndarray:
    return ((key >> U(32)) % U(buckets)).astype(np.int64)


def _announce(chunk: int, key: np.ndarray, flags: np.ndarray, strings: np.ndarray, buckets: int) -> pa.Table:
    """Distinct keys of a chunk with their flags (or-ed) and numbers of strings (summed, up to 65535), by bucket."""
    b = _bucket(key, buckets)
    packed = b.astype(U) << U(32) | key & LOW
    order = np.argsort(packed, kind="stable")
    packed = packed[order]
    heads = _heads(packed)
    if len(heads):
        flags, strings = np.bitwise_or.reduceat(flags[order], heads), np.add.reduceat(strings[order], heads)
    packed = packed[heads]
    return _parts(chunk, (packed >> U(32)).astype(np.int64), (packed & LOW).astype(np.uint32), flags[: len(heads)].astype(np.uint8), np.minimum(strings[: len(heads)], 65_535).astype(np.uint16))


#: Flags of announced keys: more than one source within the chunk; indexed.
SEVERAL, INDEXED = 1, 2
#: Strings of one anchor that are compared in one task; those of an anchor with more are dealt to several blocks.
BLOCK_STRINGS = 1_024


def _sharing(block_strings: int = BLOCK_STRINGS) -> Callable[[pa.Table], pa.Table]:
    def shared(table: pa.Table) -> pa.Table:
        """Of the keys of one bucket, by chunk, those of several sources of which one is indexed, with the number of blocks for their strings."""
        bucket = int(arrow_of(table, "bucket")[0].as_py())
        chunk, (low, flags, strings) = _gather(table, "uint32", "uint8", "uint16")
        order = np.argsort(low, kind="stable")
        low, chunk, flags, strings = low[order], chunk[order], flags[order], strings[order].astype(np.int64)
        heads = _heads(low)
        n = np.diff(np.append(heads, len(low)))
        any_flag = np.bitwise_or.reduceat(flags, heads)
        hit = _spread(heads, ((n > 1) | (any_flag & SEVERAL > 0)) & (any_flag & INDEXED > 0), len(low))
        split = _spread(heads, -(-np.add.reduceat(strings, heads) // block_strings), len(low))
        low, chunk, split = low[hit], chunk[hit], split[hit]
        order = np.argsort(chunk, kind="stable")
        return _parts(chunk[order], bucket, low[order], split[order].astype(np.uint32))

    return shared


def _known(table: pa.Table | None) -> tuple[np.ndarray, np.ndarray]:
    """Sorted (bucket, low half) of the answered keys, and their numbers of blocks."""
    if table is None or not table.num_rows:
        return np.zeros(0, U), np.zeros(0, np.uint32)
    got = [_unpack(p, "uint32", "uint32") for p in arrow_of(table, "payload").to_pylist()]
    key = np.concatenate([g[0].astype(U) | U(b) << U(32) for b, g in zip(arrow_of(table, "bucket").to_pylist(), got, strict=True)])
    order = np.argsort(key, kind="stable")
    return key[order], np.concatenate([g[1] for g in got])[order]


def _among(x: np.ndarray, known: np.ndarray) -> np.ndarray:
    if not len(known):
        return np.zeros(len(x), bool)
    return known[np.minimum(np.searchsorted(known, x), len(known) - 1)] == x


def _order(first: np.ndarray, second: np.ndarray) -> np.ndarray:
    """Stable order by two hashes. The first alone gives it unless different seconds meet in it, which is rare."""
    order = np.argsort(first, kind="stable")
    a, b = first[order], second[order]
    return np.lexsort((second, first)) if ((a[1:] == a[:-1]) & (b[1:] != b[:-1])).any() else order


def _among_pairs(first: np.ndarray, second: np.ndarray, known: np.ndarray, known_second: np.ndarray) -> np.ndarray:
    """Which pairs of hashes are among the known ones."""
    out = np.zeros(len(first), bool)
    maybe = np.flatnonzero(_among(first, np.sort(known)))
    if len(maybe):
        both = np.concatenate((np.stack((known, known_second), axis=1), np.stack((first[maybe], second[maybe]), axis=1)))
        _, same = np.unique(both, axis=0, return_inverse=True)
        listed = np.zeros(same.max() + 1, bool)
        listed[same[: len(known)]] = True
        out[maybe] = listed[same[len(known) :]]
    return out


def _low(key: np.ndarray, buckets: int) -> np.ndarray:
    return _bucket(key, buckets).astype(U) << U(32) | key & LOW


def _dealt(docs: DataFrame, id_col: str, text_col: str) -> tuple[DataFrame, int]:
    """Documents with their chunks, and the number of buckets; both follow the bytes of the input."""
    docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    total = docs.agg(F.sum(F.octet_length("text").cast("long"))).first()[0] or 0
    least = partitions(docs.sparkSession)
    chunks = max(least, total // min(16 << 20, max(4 << 20, total // 4000)))
    docs = docs.withColumn("th", F.xxhash64("text"))
    return docs.withColumn("chunk", F.pmod(F.xxhash64("doc_id", "th"), F.lit(chunks))), max(least, total // (6 << 20))


def _by(df: DataFrame, key: str, f: Callable, schema: str = PART) -> DataFrame:
    return df.groupBy(key).applyInArrow(f, schema)


def _with(docs: DataFrame, other: DataFrame, f: Callable, schema: str = PART) -> DataFrame:
    def both(left: pa.Table, right: pa.Table) -> pa.Table:
        return f(_Chunk(left), right) if left.num_rows else f(None, right)

    return docs.groupBy("chunk").cogroup(other.groupBy("chunk")).applyInArrow(both, schema)


RESULT = "doc_id long, n_units long, n_removed long, n_spans long, kept_sha256 string"


def _slices(data: np.ndarray, start: np.ndarray, size: np.ndarray, gap: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """Parts of ``data`` one after the other, each followed by ``gap`` zeros, and their offsets."""
    offsets = np.concatenate(([0], np.cumsum(size + gap)))
    out = np.zeros(offsets[-1], np.uint8)
    to = np.arange(offsets[-1] - gap * len(size))
    if gap:
        to += gap * np.repeat(np.arange(len(size)), size)
    out[to] = data[to + np.repeat(start - offsets[:-1], size)]
    return out, offsets


def _covered(n: int, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    d = np.zeros(n + 1, np.int32)
    np.add.at(d, starts, 1)
    np.add.at(d, ends, -1)
    return np.cumsum(d[:n]) > 0


def _by_row(flags: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    return np.diff(np.concatenate(([0], np.cumsum(flags)))[offsets])


def _result(c: _Chunk, offsets: np.ndarray, gone: np.ndarray, kept: list[bytes]) -> pa.Table:
    new = gone.copy()
    new[1:] &= ~gone[:-1]
    first = offsets[:-1][np.diff(offsets) > 0]
    new[first] = gone[first]
    sha = [hashlib.sha256(k).hexdigest() for k in kept]
    return pa.table([c.id_column.cast(pa.int64()), pa.array(np.diff(offsets)), pa.array(_by_row(gone, offsets)), pa.array(_by_row(new, offsets)), pa.array(sha, pa.string())], names=["doc_id", "n_units", "n_removed", "n_spans", "kept_sha256"])


# --- words ------------------------------------------------------------------------------------------------------------


def remove_repeated_words(docs: DataFrame, window: int = 20, id_col: str = "doc_id", text_col: str = "text", texts: bool = False) -> DataFrame:
    """Without each word covered by a window of ``window`` words that also starts earlier.

    Non-overlapping blocks of half a window index the documents and every rolling block probes this index. A repeat of a
    whole window holds a whole block of its earlier place, so no repeat is missed. Hits are extended to whole windows, whose
    first places are found among all documents; adjoining windows join to maximal repeats.
    Columns: doc_id, n_units (words), n_removed, n_spans, kept_sha256; with ``texts``, kept_text as well.
    """
    spec = Words(window)
    dealt, buckets = _dealt(docs, id_col, text_col)

    def announce(table: pa.Table) -> pa.Table:
        c = _Chunk(table)
        _, _, (values,), offsets = spec.units(c, 1)
        _, key, indexed = spec.probes(Sequences(values, offsets))
        order = np.argsort(key, kind="stable")
        key, indexed = key[order], indexed[order]
        heads = _heads(key)
        flags = (np.diff(np.append(heads, len(key))) > 1) * SEVERAL
        if len(heads):
            flags = flags + np.bitwise_or.reduceat(indexed, heads) * INDEXED
        return _announce(c.chunk, key[heads], flags, np.ones(len(heads), np.int64), buckets)

    def extend(c: _Chunk | None, hits: pa.Table) -> pa.Table:
        """Windows around hits: of each the chunk's first place."""
        if c is None:
            return _parts(0, 0, np.zeros(0, U))
        _, _, values, offsets = spec.units(c)
        seq, more = (Sequences(v, offsets, f) for f, v in enumerate(values))
        p, key, _ = spec.probes(seq)
        hit = np.zeros(seq.n + 1, np.int64)
        hit[p[_among(_low(key, buckets), _known(hits)[0])] + 1] = 1
        hit = np.cumsum(hit)
        near = np.zeros(seq.n, bool)
        reach = window - spec.k + 1
        near[: max(0, seq.n - reach + 1)] = hit[reach:] > hit[: len(hit) - reach] if seq.n >= reach else False
        p, whole = spec.windows(seq, near)
        second = more.hash(p, p + window)
        order = _order(whole, second)
        first = order[_heads(whole[order], second[order])]
        p, whole, second = p[first], whole[first], second[first]
        b = _bucket(whole, buckets)
        order = np.lexsort((p, b))  # places in the order of the text take few bytes
        p, whole, second = p[order], whole[order], second[order]
        row = seq.doc[p]
        return _parts(c.chunk, b[order], whole, second, c.ids[row], c.th[row], (p - offsets[row]).astype(np.uint32))

    def later(table: pa.Table) -> pa.Table:
        """By chunk, windows whose first place is in another chunk."""
        bucket = int(arrow_of(table, "bucket")[0].as_py())
        chunk, (whole, second, *place) = _gather(table, "uint64", "uint64", "int64", "int32", "uint32")
        order = np.lexsort((*place[::-1], second, whole))
        chunk, whole, second = chunk[order], whole[order], second[order]
        hit = _after(_heads(whole, second), *(x[order] for x in place))
        chunk, whole, second = chunk[hit], whole[hit], second[hit]
        order = np.argsort(chunk, kind="stable")
        return _parts(chunk[order], bucket, whole[order], (second[order] & LOW).astype(np.uint32))

    def remove(c: _Chunk | None, table: pa.Table) -> pa.Table:
        schema = [n.split()[0] for n in (RESULT + (", kept_text string" if texts else "")).split(", ")]
        if c is None:
            return pa.table([pa.array([], pa.int64())] * 4 + [pa.array([], pa.string())] * (len(schema) - 4), names=schema)
        starts, ends, values, offsets = spec.units(c)
        seq, more = (Sequences(v, offsets, f) for f, v in enumerate(values))
        p, whole = spec.windows(seq)
        second = more.hash(p, p + window)
        order = _order(whole, second)
        row = seq.doc[p[order]]
        again = np.empty(len(p), bool)
        again[order] = _after(_heads(whole[order], second[order]), c.ids[row], c.th[row], p[order] - offsets[row])
        if table.num_rows:
            got = [_unpack(x, "uint64", "uint32") for x in arrow_of(table, "payload").to_pylist()]
            again |= _among_pairs(whole, second & LOW, np.concatenate([g[0] for g in got]), np.concatenate([g[1] for g in got]).astype(U))
        gone = _covered(seq.n, p[again], p[again] + window)
        kept = _joined(c, starts, ends, offsets, ~gone)
        out = _result(c, offsets, gone, kept)
        return out.append_column("kept_text", pa.array([k.decode("utf-8", "replace") for k in kept], pa.string())) if texts else out

    shared = _by(_by(dealt, "chunk", announce), "bucket", _sharing())
    repeated = _by(_with(dealt, shared, extend), "bucket", later)
    return _with(dealt, repeated, remove, RESULT + (", kept_text string" if texts else ""))


def _joined(c: _Chunk, starts: np.ndarray, ends: np.ndarray, offsets: np.ndarray, keep: np.ndarray) -> list[bytes]:
    """The kept words of each row, joined by one space."""
    data = c.data.copy()
    take = IS_WORD[data]
    lost = np.flatnonzero(~keep)
    if len(lost):
        take &= ~_covered(len(data), starts[lost], ends[lost])
    row = np.repeat(np.arange(len(offsets) - 1), np.diff(offsets))
    kept = np.flatnonzero(keep)
    inner = kept[:-1][row[kept[:-1]] == row[kept[1:]]] if len(kept) else kept
    take[ends[inner]] = True
    data[ends[inner]] = 0x20
    bounds = np.concatenate(([0], np.cumsum(take)))[c.offsets]
    flat = data[take].tobytes()
    return [flat[a:b] for a, b in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True)]


# --- bytes ------------------------------------------------------------------------------------------------------------

PIECE = "bucket int, part int, chunk long, key long, whole long, doc long, anchor int, parts int, body binary"
#: Kinds of rows (in place of a bucket): for a chunk, strings that a smaller id holds as well, strings whose body it sends, and masks of windows
#: of a string that smaller ids hold; for a bucket of digests (in place of a chunk), windows of blocks.
FULL, OWN, MASK, WINDOW = -1, -2, -3, -4


def remove_repeated_bytes(docs: DataFrame, least: int = 50, id_col: str = "doc_id", text_col: str = "text", texts: bool = False, block_strings: int = BLOCK_STRINGS) -> DataFrame:
    """Without each byte covered by a ``least``-byte string that also starts in a document with a smaller id.

    Around each anchor that several documents share, every distinct string (one entry for each chunk, its body sent once, from the document of
    least id) is indexed by the Burrows-Wheeler transform of its bucket, whose intervals at ``least`` bytes say which ids hold each
    window; a window goes where a smaller one does. Strings of one anchor are compared in one task up to ``block_strings``. An anchor with more has its strings
    dealt to blocks by hash; each block sends the windows of its least ids, by 128-bit digests, to buckets that settle them across
    blocks, so the work stays linear however many documents surround an anchor differently. Columns: as for words, in bytes; kept_text is
    decoded with replacement where a cut falls inside a character.
    """
    if least < 21 or least > 80:
        raise ValueError("least must be 21 to 80: anchors have 20 bytes, and window masks 62 bits")
    spec = Bytes(least)
    reach = least - spec.k
    dealt, buckets = _dealt(docs, id_col, text_col)

    def announce(table: pa.Table) -> pa.Table:
        c = _Chunk(table)
        a = spec.anchors(c)
        order = np.argsort(a["key"], kind="stable")
        key, doc, whole = a["key"][order], c.ids[a["row"][order]], a["whole"][order]
        heads = _heads(key)
        last = np.append(heads, len(key))[1:] - 1
        n = np.diff(np.append(heads, len(key)))
        strings = n.copy()
        for i in np.flatnonzero(n > 8).tolist():  # often the same string again
            strings[i] = len(np.unique(whole[heads[i] : last[i] + 1]))
        return _announce(c.chunk, key[heads], (doc[heads] != doc[last]) * SEVERAL + INDEXED, strings, buckets)

    def strings(c: _Chunk | None, hits: pa.Table) -> pa.Table:
        """The chunk's first of each string at a shared anchor, and the number of blocks for its anchor."""
        if c is None:
            return _parts(0, 0, np.zeros(0, U))
        a = spec.anchors(c)
        known, parts = _known(hits)
        low = _low(a["key"], buckets)
        take = np.flatnonzero(_among(low, known))
        order = np.argsort(a["whole"][take], kind="stable")
        take = take[order[_heads(a["whole"][take][order])]]
        b = _bucket(a["whole"][take], buckets)
        order = np.argsort(b, kind="stable")
        take = take[order]
        parts = parts[np.searchsorted(known, low[take])] if len(take) else np.zeros(0, np.uint32)
        return _parts(c.chunk, b[order], a["whole"][take], c.ids[a["row"][take]], parts)

    def matched(table: pa.Table) -> pa.Table:
        """By chunk: strings that a smaller id in another chunk holds as well, and the others, whose bodies it shall send."""
        chunk, (whole, doc, parts) = _gather(table, "uint64", "int64", "uint32")
        order = np.lexsort((doc, whole))
        chunk, whole, doc, parts = chunk[order], whole[order], doc[order], parts[order]
        heads = _heads(whole)
        full = doc > _spread(heads, doc[heads], len(doc))
        out = []
        for kind, columns in ((FULL, (whole,)), (OWN, (whole, parts))):
            take = np.flatnonzero(full == (kind == FULL))
            take = take[np.argsort(chunk[take], kind="stable")]
            out.append(_parts(chunk[take], kind, *(x[take] for x in columns)))
        return pa.concat_tables(out)

    def of_kind(table: pa.Table, kind: int, *types: str) -> list[np.ndarray]:
        got = [_unpack(p, *types) for b, p in zip(arrow_of(table, "bucket").to_pylist(), arrow_of(table, "payload").to_pylist(), strict=True) if b == kind]
        return [np.concatenate([g[i] for g in got]) if got else np.zeros(0, t) for i, t in enumerate(types)]

    def pieces(c: _Chunk | None, table: pa.Table) -> pa.Table:
        """Bodies of the strings at shared anchors that no smaller id in another chunk holds."""
        names = [x.split()[0] for x in PIECE.split(", ")]
        types = [pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.binary()]
        if c is None:
            return pa.table([pa.array([], t) for t in types], names=names)
        a = spec.anchors(c)
        sent, parts = of_kind(table, OWN, "uint64", "uint32")
        by = np.argsort(sent)
        sent, parts = sent[by], parts[by]
        take = np.flatnonzero(_among(a["whole"], sent))
        order = np.argsort(a["whole"][take], kind="stable")
        take = take[order[_heads(a["whole"][take][order])]]
        parts = parts[np.searchsorted(sent, a["whole"][take])] if len(take) else np.zeros(0, np.uint32)
        body, offsets = _slices(c.data, a["start"][take], a["end"][take] - a["start"][take])
        part = (a["whole"][take] >> U(20)) % np.maximum(parts, 1).astype(U)
        cols = [_bucket(a["key"][take], buckets).astype(np.int32), part.astype(np.int32), np.full(len(take), c.chunk), a["key"][take].view(np.int64), a["whole"][take].view(np.int64), c.ids[a["row"][take]], (a["at"] - a["start"])[take].astype(np.int32), parts.astype(np.int32)]
        bodies = pa.Array.from_buffers(pa.binary(), len(take), [None, pa.py_buffer(offsets.astype(np.int32)), pa.py_buffer(body)])
        return pa.table([*map(pa.array, cols), bodies], names=names)

    def compare(table: pa.Table) -> pa.Table:
        """Masks of the windows of each piece that a smaller id holds; some anchors' pieces at a time. Of anchors with several blocks also
        the windows that no smaller id in this block holds, for the buckets of their digests."""
        key = ids_of(arrow_of(table, "key"))
        order = np.argsort(key, kind="stable")
        heads = _heads(key[order])
        n = np.diff(np.append(heads, len(order)))
        parts = ids_of(arrow_of(table, "parts"))
        order = order[_spread(heads, n > 1, len(order)) | (parts[order] > 1)]  # a string alone at its anchor shares no window
        raw, at = utf8(arrow_of(table, "body").cast(pa.binary()))
        size = (np.diff(at) + 1)[order]
        ends = np.cumsum(size)
        doc, anchor, parts = (ids_of(arrow_of(table, n))[order] for n in ("doc", "anchor", "parts"))
        chunk, whole = ids_of(arrow_of(table, "chunk"))[order], ids_of(arrow_of(table, "whole"))[order]
        heads = np.append(_heads(key[order]), len(order))
        masks = np.zeros(len(order), U)
        sent = [[np.zeros(0, t) for t in (np.int64, U, U, np.int64, np.int64, np.uint8)]]
        lo = 0
        while lo < len(heads) - 1:
            hi = max(lo + 1, int(np.searchsorted(ends[heads[1:] - 1], ends[heads[lo]] - size[heads[lo]] + (2 << 20), "right")))
            i, j = heads[lo], heads[hi]
            data, _ = _slices(raw, at[order[i:j]], size[i:j] - 1, 1)
            ranks, group = bwt.classes(data, least)
            owner = np.repeat(np.arange(i, j), size[i:j])
            begin = ends[i:j] - size[i:j] - (ends[i] - size[i])
            inner = np.arange(len(data)) - np.repeat(begin, size[i:j])
            ok = np.append(inner + least <= np.repeat(size[i:j], size[i:j]) - 1, False)[ranks]
            begins, group = ranks[ok], group[ok]
            if len(begins):
                d = doc[owner[begins]]
                g = _heads(group)
                smaller = d > _spread(g, np.minimum.reduceat(d, g), len(d))
                seen = begins[smaller]
                np.bitwise_or.at(masks, owner[seen], U(1) << (inner[seen] - anchor[owner[seen]] + reach).astype(U))
                rest = begins[~smaller & (parts[owner[begins]] > 1)]
                if len(rest):
                    digests = [Sequences(v[data], np.array([0, len(data)]), f).hash(rest, rest + least) for f, v in enumerate((BYTE_VALUES, MORE_VALUES))]
                    o = owner[rest]
                    sent.append([_bucket(digests[0], buckets), *digests, doc[o], np.stack((chunk[o], whole[o]), axis=1), (inner[rest] - anchor[o] + reach).astype(np.uint8)])
            lo = hi
        take = np.flatnonzero(masks)
        take = take[np.argsort(chunk[take], kind="stable")]
        out = [_parts(chunk[take], MASK, whole[take].view(U), masks[take])]
        if len(sent) > 1:
            b, first, second, d, owners, bit = (np.concatenate([x[k] for x in sent[1:]]) for k in range(6))
            by = np.argsort(b, kind="stable")
            out.append(_parts(b[by], WINDOW, first[by], second[by], d[by], owners[by, 0], owners[by, 1], bit[by]))
        return pa.concat_tables(out)

    def settled(table: pa.Table) -> pa.Table:
        """Of the windows that blocks sent to one bucket: by chunk, masks of those that a smaller id in another block holds. Masks pass."""
        if arrow_of(table, "bucket")[0].as_py() != WINDOW:
            return table
        _, (first, second, doc, chunk, whole, bit) = _gather(table, "uint64", "uint64", "int64", "int64", "int64", "uint8")
        order = np.lexsort((doc, second, first))
        heads = _heads(first[order], second[order])
        take = order[doc[order] > _spread(heads, doc[order][heads], len(doc))]
        take = take[np.lexsort((whole[take], chunk[take]))]
        runs = _heads(chunk[take], whole[take])
        masks = np.bitwise_or.reduceat(U(1) << bit[take].astype(U), runs) if len(runs) else np.zeros(0, U)
        return _parts(chunk[take][runs], MASK, whole[take][runs].view(U), masks)

    def remove(c: _Chunk | None, table: pa.Table) -> pa.Table:
        schema = [n.split()[0] for n in (RESULT + (", kept_text string" if texts else "")).split(", ")]
        if c is None:
            return pa.table([pa.array([], pa.int64())] * 4 + [pa.array([], pa.string())] * (len(schema) - 4), names=schema)
        a = spec.anchors(c)
        doc = c.ids[a["row"]]
        order = np.argsort(a["whole"], kind="stable")
        heads = _heads(a["whole"][order])
        first_doc = np.empty(len(doc), np.int64)
        first_doc[order] = _spread(heads, doc[order][heads], len(doc))
        full = (doc > first_doc) | _among(a["whole"], np.sort(of_kind(table, FULL, "uint64")[0]))
        starts, ends = [a["start"][full]], [a["end"][full]]
        whole, masks = of_kind(table, MASK, "uint64", "uint64")
        if len(whole):
            by = np.argsort(whole)
            runs = _heads(whole[by])
            masks, whole = np.bitwise_or.reduceat(masks[by], runs), whole[by][runs]
            part = np.flatnonzero(~full & _among(a["whole"], whole))
            mask = masks[np.searchsorted(whole, a["whole"][part])]
            for bit in range(reach + 1):
                s = a["at"][part[mask >> U(bit) & U(1) > 0]] + bit - reach
                starts.append(s)
                ends.append(s + least)
        gone = _covered(len(c.data), np.concatenate(starts), np.concatenate(ends))
        bounds = np.concatenate(([0], np.cumsum(~gone)))[c.offsets]
        flat = c.data[~gone].tobytes()
        kept = [flat[x:y] for x, y in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True)]
        out = _result(c, c.offsets, gone, kept)
        return out.append_column("kept_text", pa.array([k.decode("utf-8", "replace") for k in kept], pa.string())) if texts else out

    shared = _by(_by(dealt, "chunk", announce), "bucket", _sharing(block_strings))
    found = _by(_with(dealt, shared, strings), "bucket", matched)
    masks = _with(dealt, found, pieces, PIECE).groupBy("bucket", "part").applyInArrow(compare, PART)
    masks = masks.groupBy("chunk", "bucket").applyInArrow(settled, PART)
    return _with(dealt, found.where(F.col("bucket") == FULL).unionByName(masks), remove, RESULT + (", kept_text string" if texts else ""))
