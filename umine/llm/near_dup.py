"""MinHash near-duplicates with an LSH forest.

Every distinct shingle set gets a signature of ``trees`` labels of ``depth`` minima each. In each tree the sets are sorted
by their label; sets are candidates if their labels share a prefix. How long a prefix depends on the region: a region of at
most ``REGION`` sets with ``SHALLOW`` equal minima is taken whole; in a denser one each set is a candidate of its neighbours in
the sorted order and of the first set of its sub-region, which further minima split off until it is small or at full depth.
Candidates whose signatures agree too little (six standard deviations) go; links are confirmed on full sets. Neighbours join
nearly all of a dense region. So that no link is lost there, a second pass compares, in each dense region, longer signatures of
all sets outside its largest component with those of the whole region. A large region is a grid of cells, so that each such set
meets every set of the region in one cell, whatever the region's size. Full sets travel with the signatures and are compared in
the cell, which reports only links that join components not yet joined there: its output is linear in its rows.

Sets are sorted by ranges of (tree, label, id), so a region of any size is spread over tasks. Equal sets are one node.

Edge cases: null and empty texts, and texts without words, have an empty set and link with nothing; texts with fewer words
than a shingle are one shingle; a null id sorts before others and is returned as null; rows that share an id are one node;
an empty table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import LOWER, MISSING_ID, U, Sequences, blocks, components, cut, ids_of, mix, only_in, partitions, utf8, word_spans, word_values

TREES, DEPTH, SHALLOW, REGION = 16, 6, 3, 32
_FACTORS = mix(np.arange(1, TREES * DEPTH + 1, dtype=U) * U(0xBF58476D1CE4E5B9)) | U(1)
SKETCH = 512
_MORE = mix(np.arange(1001, 1001 + SKETCH, dtype=U) * U(0xBF58476D1CE4E5B9)) | U(1)
_SECOND = U(0x94D049BB133111EB)


def shingle_sets(data: np.ndarray, offsets: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct hashes of the shingles by row (ascending), and the rows' offsets in them."""
    data = LOWER[data]
    starts, _, words = word_spans(data, offsets)
    seq = Sequences(word_values(data, starts), words)
    n = np.diff(words)
    first = np.flatnonzero(np.arange(seq.n) + width <= words[1:][seq.doc])
    short = np.flatnonzero((n > 0) & (n < width))
    h = np.concatenate((seq.hash(first, first + width), seq.hash(words[:-1][short], words[1:][short])))
    row = np.concatenate((seq.doc[first], short))
    order = np.argsort(h)
    order = order[np.argsort(row[order].astype(np.uint16 if len(n) < 65536 else np.int64), kind="stable")]
    h, row = h[order], row[order]
    new = np.ones(len(h), bool)
    new[1:] = (h[1:] != h[:-1]) | (row[1:] != row[:-1])
    h, row = h[new], row[new]
    return h, np.searchsorted(row, np.arange(len(n) + 1))


def _signed(width: int):
    def sign(batches):
        for batch in batches:
            ids = ids_of(batch.column(0))
            all_data, all_offsets = utf8(batch.column(1))
            for lo, hi in blocks(all_offsets, 1 << 20):
                base = all_offsets[lo]
                h, at = shingle_sets(all_data[base : all_offsets[hi]], all_offsets[lo : hi + 1] - base, width)
                n = np.diff(at)
                full = np.flatnonzero(n)
                heads = at[:-1][full]
                sig = np.zeros((len(full), TREES * DEPTH), ">u4")
                digest = np.zeros((len(full), 2), U)
                if len(full):
                    digest[:, 0], digest[:, 1] = np.add.reduceat(mix(h ^ _SECOND), heads), np.add.reduceat(mix(h * _SECOND), heads)
                    for i, f in enumerate(_FACTORS):
                        sig[:, i] = np.minimum.reduceat((h * f) >> U(32), heads)
                sigs, digests = [None] * len(n), [None] * len(n)
                for k, r in enumerate(full.tolist()):
                    sigs[r], digests[r] = sig[k].tobytes(), digest[k].tobytes()
                yield pa.RecordBatch.from_arrays([pa.array(ids[lo:hi]), pa.array(n.astype(np.int64)), pa.array(digests, pa.binary()), pa.array(sigs, pa.binary())], ["id", "n", "digest", "sig"])

    return sign


def _planted(batches):
    """A row for each tree of each node."""
    for batch in batches:
        ids = ids_of(batch.column(0))
        sigs = batch.column(1).to_pylist()
        w = DEPTH * 4
        for t in range(TREES):
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(ids), t, np.int32)), pa.array([s[t * w : t * w + w] for s in sigs], pa.binary()), pa.array(ids)], ["tree", "label", "node"])


def _paired(tree: np.ndarray, label: np.ndarray, node: np.ndarray, fresh: int) -> tuple[np.ndarray, np.ndarray]:
    """Candidates among sorted rows; pairs whose later row is before ``fresh`` are already known."""
    n = len(tree)
    same = np.concatenate(((tree[1:] == tree[:-1])[:, None], label[1:] == label[:-1]), axis=1)
    common = np.concatenate(([-1], np.cumprod(same, axis=1).sum(axis=1) - 1))
    region, small = np.zeros(n, np.int64), np.zeros(n, bool)
    for d in range(SHALLOW, DEPTH + 1):
        ids = np.cumsum(common < d)
        size = np.bincount(ids)[ids]
        take = ~small & ((size <= REGION) | (d == DEPTH))
        region[take] = ids[take] + d * (n + 1)
        small |= size <= REGION
    wide = np.cumsum(common < SHALLOW)
    crowded = np.bincount(wide)[wide] > REGION
    out = []
    for lag in range(1, min(REGION, n)):
        a, b = np.arange(n - lag), np.arange(lag, n)
        ok = (region[a] == region[b]) & ~crowded[b] | (lag == 1) & (wide[a] == wide[b])
        ok &= b >= fresh
        out.append((a[ok], b[ok]))
    dense = np.flatnonzero(crowded)
    if len(dense):
        first = np.searchsorted(region_run := np.cumsum(np.concatenate(([True], region[1:] != region[:-1]))), region_run[dense])
        out.append((first, dense))
    a, b = (np.concatenate([o[i] for o in out]) if out else np.zeros(0, np.int64) for i in range(2))
    a, b = node[a], node[b]
    return np.minimum(a, b)[a != b], np.maximum(a, b)[a != b]


def _neighbours(batches):
    held = None
    for batch in batches:
        if not batch.num_rows:
            continue
        tree = ids_of(batch.column(0))
        label = np.frombuffer(b"".join(batch.column(1).to_pylist()), np.uint32).reshape(-1, DEPTH)
        node = ids_of(batch.column(2))
        fresh = 0
        if held is not None:
            fresh = len(held[0])
            tree, label, node = (np.concatenate(x) for x in zip(held, (tree, label, node), strict=True))
        a, b = _paired(tree, label, node, fresh)
        pairs = np.unique(np.stack((a, b), axis=1), axis=0) if len(a) else np.zeros((0, 2), np.int64)
        yield pa.RecordBatch.from_arrays([pa.array(pairs[:, 0]), pa.array(pairs[:, 1])], ["a", "b"])
        held = tree[-REGION:], label[-REGION:], node[-REGION:]


def _least(threshold: float, values: int = TREES * DEPTH, deviations: float = 6) -> float:
    """Signature values that a pair at the threshold shares, less some standard deviations."""
    return threshold * values - deviations * (threshold * (1 - threshold) * values) ** 0.5


def _sketches(width: int):
    """Longer signatures, of one byte a value, for sets of dense regions, and the sets themselves."""

    def sketches(batches):
        for batch in batches:
            ids = ids_of(batch.column(0))
            data, offsets = utf8(batch.column(1))
            for lo, hi in blocks(offsets, 1 << 20):
                h, at = shingle_sets(data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo], width)
                full = np.flatnonzero(np.diff(at))
                low = np.zeros((len(full), SKETCH), np.uint8)
                for i, f in enumerate(_MORE if len(full) else ()):
                    low[:, i] = np.minimum.reduceat((h * f) >> U(32), at[:-1][full]) & U(255)
                sets = [h[s:e].tobytes() for s, e in zip(at[:-1][full].tolist(), at[1:][full].tolist(), strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array(ids[lo:hi][full]), pa.array([x.tobytes() for x in low], pa.binary()), pa.array(sets, pa.binary())], ["node", "low", "elements"])

    return sketches


def _linked(one: np.ndarray, others: list[np.ndarray], percent: int) -> np.ndarray:
    """Which of the sorted sets ``others`` have a similarity of at least percent/100 with the sorted set ``one``."""
    n = np.array([len(x) for x in others])
    flat = np.concatenate(others)
    at = np.searchsorted(one, flat)
    hit = one[np.minimum(at, len(one) - 1)] == flat
    both = np.add.reduceat(hit, np.cumsum(n) - n, dtype=np.int64)
    return 100 * both >= percent * (len(one) + n - both)


def _stragglers(percent: int):
    least = _least(percent / 100, SKETCH, 4.5)

    def cell(table):
        """Links of one cell's probes with its rows: each joins two components that no link before has joined."""
        node, component, probe = (table.column(c).to_numpy() for c in ("node", "component", "probe"))
        low = np.frombuffer(b"".join(table.column("low").to_pylist()), np.uint8).reshape(len(node), -1)
        sets = [np.frombuffer(x, U) for x in table.column("elements").to_pylist()]
        root: dict[int, int] = {}

        def find(x: int) -> int:
            while (p := root.setdefault(x, x)) != x:
                root[x] = x = root.setdefault(p, p)
            return x

        held = np.flatnonzero(~probe)
        others, out = low[held], []
        for i in np.flatnonzero(probe).tolist():
            share = (others == low[i]).sum(axis=1)
            near = held[share >= least]
            near = near[np.argsort(-share[share >= least], kind="stable")]
            for lo in range(0, len(near), 64):
                own = find(int(component[i]))
                some = [k for k in near[lo : lo + 64].tolist() if find(int(component[k])) != own]
                if not some:
                    continue
                for k, good in zip(some, _linked(sets[i], [sets[k] for k in some], percent).tolist(), strict=True):
                    a, b = find(int(component[i])), find(int(component[k]))
                    if good and a != b:
                        root[max(a, b)] = min(a, b)
                        out.append((int(min(node[i], node[k])), int(max(node[i], node[k]))))
        return pa.RecordBatch.from_arrays([pa.array([x for x, _ in out], pa.int64()), pa.array([y for _, y in out], pa.int64())], ["a", "b"])

    def across(batches):
        """Cells of rows sorted by region and cell; one cell is held at a time."""
        name, held = None, []
        for batch in batches:
            keys = list(zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True))
            cuts = [0, *(i for i in range(1, len(keys)) if keys[i] != keys[i - 1]), len(keys)]
            for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
                if lo == hi:
                    continue
                if keys[lo] != name:
                    if held:
                        yield cell(pa.Table.from_batches(held))
                    name, held = keys[lo], []
                held.append(batch.slice(lo, hi - lo))
        if held:
            yield cell(pa.Table.from_batches(held))

    return across


#: What one cell holds on each side at most, in the mean: sets, and elements of sets.
CELL_SETS, CELL_ELEMENTS = 1_024, 1 << 20


def _grid(regions: DataFrame, block: int = CELL_SETS) -> DataFrame:
    """(region, cell, node, component, probe) of (region, node, n, component): in each region of several components, every row outside
    its largest component (a probe) shares one cell with every row. A side of a cell has about ``block`` sets or CELL_ELEMENTS elements."""
    parts = regions.groupBy("region", "component").agg(F.count("*").alias("count"), F.sum("n").alias("n"))
    sizes = parts.groupBy("region").agg(F.max(F.struct("count", "component", "n")).alias("m"), F.sum("count").alias("count"), F.sum("n").alias("n")).where("count > m.count")
    slots = lambda c, n: F.ceil(F.greatest(c / block, n / CELL_ELEMENTS)).cast("int")
    sizes = sizes.select("region", F.col("m.component").alias("largest"), slots(F.col("count"), F.col("n")).alias("across"), slots(F.col("count") - F.col("m.count"), F.col("n") - F.col("m.n")).alias("down"))
    rows = cut(regions.join(cut(sizes), "region"))  # a plain join of two tables, so that the engine can split a large region
    every = lambda c: F.explode(F.sequence(F.lit(0), F.col(c) - 1))
    own = lambda c: F.pmod(F.xxhash64("node"), F.col(c)).cast("int")
    held = rows.withColumn("i", every("down")).withColumn("j", own("across")).withColumn("probe", F.lit(False))
    probes = rows.where("component <> largest").withColumn("i", own("down")).withColumn("j", every("across")).withColumn("probe", F.lit(True))
    return held.unionByName(probes).select("region", (F.col("i").cast("long") * F.col("across") + F.col("j")).alias("cell"), "node", "component", "probe")


def _agreeing(threshold: float):
    least = _least(threshold)

    def agree(batches):
        for batch in batches:
            if batch.num_rows:
                x, y = (np.frombuffer(b"".join(batch.column(i).to_pylist()), np.uint8).reshape(batch.num_rows, -1) for i in (2, 3))
                keep = pa.array((x == y).sum(axis=1) >= least)
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], ["a", "b"]).filter(keep)

    return agree


def _low_bytes(batches):
    for batch in batches:
        sigs = [s[3::4] for s in batch.column(1).to_pylist()]
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sigs, pa.binary())], ["node", "low"])


def _sets(width: int):
    def sets(batches):
        for batch in batches:
            ids = ids_of(batch.column(0))
            data, offsets = utf8(batch.column(1))
            for lo, hi in blocks(offsets, 1 << 20):
                h, at = shingle_sets(data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo], width)
                yield pa.RecordBatch.from_arrays([pa.array(ids[lo:hi]), pa.array([h[s:e].tobytes() for s, e in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)], pa.binary())], ["node", "elements"])

    return sets


def _confirmed(percent: int):
    def confirm(batches):
        for batch in batches:
            keep = []
            for x, y in zip(batch.column(2), batch.column(3), strict=True):
                x, y = (np.frombuffer(v.as_buffer(), U) for v in (x, y))
                if min(len(x), len(y)) * 100 < max(len(x), len(y)) * percent:
                    keep.append(False)
                    continue
                z = np.concatenate((x, y))
                z.sort(kind="stable")
                both = int((z[1:] == z[:-1]).sum())
                keep.append(100 * both >= percent * (len(x) + len(y) - both))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], ["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return confirm


def near_duplicates(docs: DataFrame, percent: int = 85, width: int = 5, id_col: str = "doc_id", text_col: str = "text", block: int = CELL_SETS) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept) by row: groups of documents that links of Jaccard similarity >= percent/100 connect."""
    spark = docs.sparkSession
    docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    signed = cut(docs.mapInArrow(_signed(width), "id long, n long, digest binary, sig binary"))
    nodes = cut(signed.where("n > 0").groupBy("digest").agg(F.min(F.struct("id", "sig")).alias("m"), F.min("n").alias("n")).select("digest", F.col("m.id").alias("node"), "n", F.col("m.sig").alias("sig")))
    n = max(partitions(spark), nodes.count() * TREES // 200_000)
    forest = cut(nodes.select("node", "sig").mapInArrow(_planted, "tree int, label binary, node long"))
    in_order = lambda df: df.repartitionByRange(n, "tree", "label", "node").sortWithinPartitions("tree", "label", "node")
    pairs = cut(in_order(forest).mapInArrow(_neighbours, "a long, b long").distinct())
    low = nodes.select("node", "sig").mapInArrow(_low_bytes, "node long, low binary")
    close = pairs.join(low.toDF("a", "low_a"), "a").join(low.toDF("b", "low_b"), "b").select("a", "b", "low_a", "low_b").mapInArrow(_agreeing(percent / 100), "a long, b long")

    def confirmed(close: DataFrame) -> DataFrame:
        close = cut(close)
        wanted = close.select(F.explode(F.array("a", "b")).alias("node")).distinct()
        texts = only_in(docs.select(F.coalesce("doc_id", F.lit(MISSING_ID)).alias("node"), "text"), wanted, "node")
        sets = texts.mapInArrow(_sets(width), "node long, elements binary")
        return cut(close.join(sets.toDF("a", "set_a"), "a").join(sets.toDF("b", "set_b"), "b").select("a", "b", "set_a", "set_b").mapInArrow(_confirmed(percent), "a long, b long"))

    links = confirmed(close)
    found = components(links)
    found = cut(found)
    placed = forest.select(F.concat(F.hex("tree"), F.lit("/"), F.hex(F.substring("label", 1, SHALLOW * 4))).alias("region"), "node")
    crowd = cut(placed.groupBy("region").count().where(F.col("count") > REGION).select("region"))
    if crowd.limit(1).count():
        regions = only_in(placed, crowd, "region").join(found, "node", "left").join(nodes.select("node", "n"), "node")
        regions = cut(regions.select("region", "node", "n", F.coalesce("component", "node").alias("component")))
        cells = cut(_grid(regions, block))
        texts = only_in(docs.select(F.coalesce("doc_id", F.lit(MISSING_ID)).alias("node"), "text"), cells.select("node").distinct(), "node")
        sketched = texts.mapInArrow(_sketches(width), "node long, low binary, elements binary")
        rows = cells.join(sketched, "node").select("region", "cell", "node", "component", "probe", "low", "elements")
        rows = rows.repartition(n, "region", "cell").sortWithinPartitions("region", "cell")
        more = cut(rows.mapInArrow(_stragglers(percent), "a long, b long").distinct())
        if more.limit(1).count():
            found = components(links.unionByName(more))
    classes = cut(nodes.select("digest", "node").join(found, "node", "left").select("digest", F.coalesce("component", "node").alias("component")))
    out = signed.select("id", "n", "digest").join(classes, "digest", "left").select("id", "n", F.coalesce("component", "id").alias("component"))
    real = lambda c: F.when(F.col(c) != MISSING_ID, F.col(c))
    return out.select(real("id").alias("doc_id"), F.col("n").alias("n_shingles"), real("component").alias("component_id"), (F.col("id") == F.col("component")).alias("kept"))
