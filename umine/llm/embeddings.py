"""Near-duplicate embeddings by product quantisation.

Unit vectors go to coarse inverted lists; residuals are coded by subspace. A vector probes the lists that can hold a vector within
the wanted distance r: those whose bisecting plane with its own list is near enough. In the worst case, a difference of length r
perpendicular to that plane, nearly all lists of high-dimensional data stay. A difference has about r / sqrt(D) of its length in any one
direction, with D the sample's effective dimension, so planes farther than ``DEVIATIONS`` times that are left out; where D is small
this excludes nothing that the worst case does not. Recall on pairs at the threshold is measured in the tests (above 0.999).
In the probed lists, distances come from asymmetric tables, one for each query; a member stays a candidate unless its table distance less its
own coding error exceeds r, so coding loses no link. Candidates are confirmed by exact cosines in double precision.

The quantiser is fitted on a bounded sample (``SAMPLE`` vectors by hash of the id, fewer if they are long); every vector is indexed and
probes. Neighbouring lists form cells; a vector is sent once to each cell that holds a list it probes. Large cells are dealt to several
tasks in blocks, in all combinations of members and probes. Tasks report sums and spanning forests rather than pairs, so output is linear
in a group's size. Equal vectors (by a 128-bit digest) are one node with a multiplicity.

Edge cases: null, zero, non-finite or null-holding vectors, and those with a null label, link with nothing; vectors of different lengths
do not link; beyond the ``MODELS`` most common lengths there is no quantiser, and all pairs of a label and length are compared in blocks; rows
that share an id, or have none, are not linked with one another unless their vectors are equal; an empty table gives no rows; extra
columns are ignored.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import MISSING_ID, arrow_of, components, cut, ids_of

SAMPLE, SAMPLE_BYTES, MODELS = 16_384, 32 << 20, 32
SUBSPACES, CODES = 8, 256
LIST, LISTS, BLOCK = 8, 4_096, 8_192
DEVIATIONS = 4.0
#: Broadcast tables of block counts have at most this many rows.
BROADCAST_ROWS = 200_000
BOTH, MEMBER, PROBE = 0, 1, 2


def _matrix(column: pa.Array) -> np.ndarray:
    rows = [np.frombuffer(v, np.float64) for v in column.to_pylist()]
    return np.stack(rows) if rows else np.zeros((0, 1))


def _nearest(x: np.ndarray, centres: np.ndarray) -> np.ndarray:
    c2 = (centres**2).sum(axis=1)
    return np.concatenate([np.argmin(c2 - 2 * x[i : i + 2048] @ centres.T, axis=1) for i in range(0, len(x), 2048)]) if len(x) else np.zeros(0, np.int64)


def _k_means(x: np.ndarray, k: int, rounds: int, rng: np.random.Generator) -> np.ndarray:
    centres = x[rng.choice(len(x), min(k, len(x)), replace=False)].copy()
    for _ in range(rounds):
        near = _nearest(x, centres)
        order = np.argsort(near, kind="stable")
        used, first = np.unique(near[order], return_index=True)
        centres[used] = np.add.reduceat(x[order], first, axis=0) / np.diff(np.append(first, len(x)))[:, None]
    return centres


class Quantiser:
    """Coarse centres, the cells that group them, and the residuals' codebooks."""

    def __init__(self, sample: np.ndarray, lists: int, cells: int, seed: int = 7) -> None:
        rng = np.random.default_rng(seed)
        self.width = -(-sample.shape[1] // SUBSPACES) * SUBSPACES
        x = self.padded(sample)
        self.centres = _k_means(x, lists, 4, rng)
        self.cell_of = _nearest(self.centres, _k_means(self.centres, min(cells, len(self.centres)), 6, rng)) if cells > 1 else np.zeros(len(self.centres), np.int64)
        parts = np.split(x - self.centres[_nearest(x, self.centres)], SUBSPACES, axis=1)
        self.books = [_k_means(p, CODES, 5, rng) for p in parts]
        spread = np.linalg.eigvalsh(np.cov(x.T)) if len(x) > 1 else np.ones(1)
        self.slack = min(1.0, DEVIATIONS / max(1.0, spread.sum() ** 2 / max((spread**2).sum(), 1e-300)) ** 0.5)

    def padded(self, x: np.ndarray) -> np.ndarray:
        return np.pad(x, ((0, 0), (0, self.width - x.shape[1])))

    def encode(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """List and codes of each unit vector."""
        x = self.padded(x)
        own = _nearest(x, self.centres)
        parts = np.split(x - self.centres[own], SUBSPACES, axis=1)
        return own, np.stack([_nearest(p, b) for p, b in zip(parts, self.books, strict=True)], axis=1).astype(np.uint8)

    def decode(self, own: np.ndarray, codes: np.ndarray) -> np.ndarray:
        return self.centres[own] + np.concatenate([b[codes[:, i]] for i, b in enumerate(self.books)], axis=1)

    def probes(self, x: np.ndarray, own: np.ndarray, reach: float) -> np.ndarray:
        """Which lists to look into for vectors within ``reach`` of each."""
        x = self.padded(x)
        c2 = (self.centres**2).sum(axis=1)
        d = c2 - 2 * x @ self.centres.T
        apart = np.sqrt(np.maximum(c2 + c2[own][:, None] - 2 * self.centres[own] @ self.centres.T, 0))
        return d - d[np.arange(len(x)), own][:, None] <= 2 * apart * (reach * self.slack + 1e-6) + 1e-9

    def distances(self, q: np.ndarray, row: np.ndarray, at: np.ndarray, own: np.ndarray, codes: np.ndarray, squares: np.ndarray) -> np.ndarray:
        """Squared table distances of the pairs (q[row], member at)."""
        q = self.padded(q)
        out = squares[at] + (q**2).sum(axis=1)[row] - 2 * (q @ self.centres.T)[row, own[at]]
        for i, part in enumerate(np.split(q, SUBSPACES, axis=1)):
            out -= 2 * (part @ self.books[i].T)[row, codes[at, i]]
        return out


def _clean(batches):
    for batch in batches:
        ids, labels = ids_of(batch.column(0)), batch.column(2).to_pylist()
        out = []
        for i, v, label in zip(ids.tolist(), batch.column(1).to_pylist(), labels, strict=True):
            if v is None or label is None or not v or None in v:
                continue
            x = np.array(v, np.float64)
            if np.isfinite(x).all() and x.any():
                own = (x + 0.0).tobytes()  # no negative zeros
                out.append((i, str(label), len(x), hashlib.blake2b(own, digest_size=16).digest(), own))
        yield pa.RecordBatch.from_arrays([pa.array([o[k] for o in out], t) for k, t in enumerate((pa.int64(), pa.string(), pa.int32(), pa.binary(), pa.binary()))], ["vec_id", "label", "dims", "digest", "vec"])


def _unit(x: np.ndarray) -> np.ndarray:
    x = x / np.abs(x).max(axis=1, keepdims=True)
    return x / np.linalg.norm(x, axis=1, keepdims=True)


SENT = "label string, dims int, cell int, own_cell boolean, node long, n long, list int, code binary, vec binary"


def _index(models, reach: float):
    """Each vector with its list and codes, once for each cell that it probes."""

    def index(batches):
        for whole in batches:
            dims = np.array(whole.column(1).to_pylist())
            for d in np.unique(dims):
                same = whole.filter(pa.array(dims == d))
                model = models.value.get(int(d))
                for i in range(0, same.num_rows, 512):
                    own = same.slice(i, 512)
                    n = own.num_rows
                    if model is None:
                        row, cell, home, at, codes = np.arange(n), np.zeros(n, np.int64), np.zeros(n, np.int64), np.zeros(n, np.int64), [b""] * n
                    else:
                        x = _unit(_matrix(own.column(4)))
                        at, packed = model.encode(x)
                        codes, home = [c.tobytes() for c in packed], model.cell_of[at]
                        row, cell = np.nonzero(np.add.reduceat(model.probes(x, at, reach)[:, np.argsort(model.cell_of, kind="stable")], np.searchsorted(np.sort(model.cell_of), np.unique(model.cell_of)), axis=1))
                        cell = np.unique(model.cell_of)[cell]
                    r = pa.array(row)
                    columns = [own.column(0).take(r), own.column(1).take(r), pa.array(cell.astype(np.int32)), pa.array(cell == home[row]), own.column(2).take(r), own.column(3).take(r), pa.array(at.astype(np.int32)).take(r), pa.array(codes, pa.binary()).take(r), own.column(4).take(r)]
                    yield pa.RecordBatch.from_arrays(columns, [c.split()[0] for c in SENT.split(", ")])

    return index


def _search(models, least: float, reach: float):
    schema = pa.schema([("node", pa.int64()), ("n", pa.int64()), ("other", pa.int64()), ("looked", pa.int64())])

    def search(rows: pa.Table) -> pa.Table:
        role = arrow_of(rows, "role").to_numpy()
        model = models.value.get(arrow_of(rows, "dims")[0].as_py())
        node, copies, own = ids_of(arrow_of(rows, "node")), ids_of(arrow_of(rows, "n")), arrow_of(rows, "list").to_numpy()
        unit = _unit(_matrix(arrow_of(rows, "vec")))
        held, asked = np.flatnonzero(role != PROBE), np.flatnonzero(role != MEMBER)
        held = held[np.argsort(own[held], kind="stable")]
        ids, x, lists = node[held], unit[held], own[held]
        if model is not None and len(held):
            codes = np.frombuffer(b"".join(arrow_of(rows, "code").take(pa.array(held)).to_pylist()), np.uint8).reshape(len(held), -1)
            back = model.decode(lists, codes)
            error, squares = np.linalg.norm(model.padded(x) - back, axis=1), (back**2).sum(axis=1)
        sums: dict[int, int] = {}
        root: dict[int, int] = {}
        looked = 0

        def find(v: int) -> int:
            while (p := root.setdefault(v, v)) != v:
                root[v] = v = root.setdefault(p, p)
            return v

        for i in range(0, len(asked) if len(held) else 0, 256):
            mine = asked[i : i + 256]
            q = unit[mine]
            wanted = node[mine][:, None] < ids[None]
            if model is not None:
                wanted &= model.probes(q, own[mine], reach)[:, lists]
            row, at = np.nonzero(wanted)
            looked += len(row)
            if model is not None:
                near = np.sqrt(np.maximum(model.distances(q, row, at, lists, codes, squares), 0)) - error[at] <= reach + 1e-6
                row, at = row[near], at[near]
            good = [np.einsum("ij,ij->i", q[row[k : k + 50_000]], x[at[k : k + 50_000]]) >= least for k in range(0, len(row), 50_000)]
            good = np.concatenate(good) if good else np.zeros(0, bool)
            row, at = mine[row[good]], held[at[good]]
            for a, b, m, n in zip(node[row].tolist(), node[at].tolist(), copies[row].tolist(), copies[at].tolist(), strict=True):
                sums[a], sums[b] = sums.get(a, 0) + n, sums.get(b, 0) + m
                r, s = find(a), find(b)
                if r != s:
                    root[max(r, s)] = min(r, s)
        nodes = list(sums)
        out = pa.table([pa.array(nodes, pa.int64()), pa.array([sums[v] for v in nodes], pa.int64()), pa.array([find(v) for v in nodes], pa.int64()), pa.array([0] * len(nodes), pa.int64())], schema=schema)
        return pa.concat_tables([out, pa.table([[None], [0], [None], [looked]], schema=schema)])

    return search


def _found(nodes: DataFrame, least: float, lists: int | None, block: int) -> DataFrame:
    """(node, n, other, looked): links summed by node and task, spanning forests, and the pairs whose table distance was looked up (node is null)."""
    spark = nodes.sparkSession
    counts = nodes.groupBy("dims", "label").count().groupBy("dims").agg(F.sum("count").alias("n"), F.max("count").alias("most")).orderBy(F.desc("n"), "dims").limit(MODELS).collect()
    models = {}
    for r in counts:
        size = int(max(64, min(SAMPLE, SAMPLE_BYTES // (8 * r["dims"]))))
        sample = nodes.where(F.col("dims") == r["dims"]).orderBy(F.xxhash64("node"), "node").limit(size).select("vec").collect()
        x = _unit(np.stack([np.frombuffer(v["vec"], np.float64) for v in sample]))
        models[r["dims"]] = Quantiser(x, lists or int(min(LISTS, len(x) // 4 + 1, max(4, r["most"] // LIST))), -(-r["most"] // block))
    shared = spark.sparkContext.broadcast(models)
    reach = float((2 - 2 * least) ** 0.5)
    sent = cut(nodes.select("label", "dims", "node", "n", "vec").mapInArrow(_index(shared, reach), SENT))
    key = ["label", "dims", "cell"]
    parts = lambda c: F.ceil(c / block).cast("int")
    grid = cut(sent.groupBy(*key).agg(F.greatest(F.lit(1), parts(F.sum(F.col("own_cell").cast("int")))).alias("m"), parts(F.count("*")).alias("q")))
    several = grid.where("m > 1 or q > 1")
    several = F.broadcast(several) if several.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS else several
    rows = sent.join(several, key, "left").withColumns({"m": F.coalesce("m", F.lit(1)), "q": F.coalesce("q", F.lit(1))})
    every = lambda c: F.explode(F.sequence(F.lit(0), F.col(c) - 1))
    part = lambda c: F.pmod(F.xxhash64("node", "code"), F.col(c)).cast("int")
    single = (F.col("m") == 1) & (F.col("q") == 1)
    alone = rows.where(single).withColumns({"mb": F.lit(0), "qb": F.lit(0), "role": F.when(F.col("own_cell"), BOTH).otherwise(PROBE)})
    members = rows.where(~single & F.col("own_cell")).withColumn("qb", every("q")).withColumns({"mb": part("m"), "role": F.lit(MEMBER)})
    probes = rows.where(~single).withColumn("mb", every("m")).withColumns({"qb": part("q"), "role": F.lit(PROBE)})
    dealt = [d.select(*key, "mb", "qb", "role", "node", "n", "list", "code", "vec") for d in (alone, members, probes)]
    return cut(dealt[0].unionByName(dealt[1]).unionByName(dealt[2]).groupBy(*key, "mb", "qb").applyInArrow(_search(shared, least, reach), "node long, n long, other long, looked long"))


def _nodes(vectors: DataFrame, id_col: str, vector_col: str, label_col: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """All ids, the rows that can link, and one node for each distinct vector of a label."""
    rows = vectors.select(F.coalesce(F.col(id_col).cast("long"), F.lit(MISSING_ID)).alias("vec_id"), F.col(vector_col).alias("v"), F.col(label_col).alias("label"))
    clean = cut(rows.mapInArrow(_clean, "vec_id long, label string, dims int, digest binary, vec binary"))
    first = F.min(F.struct("vec_id", "vec")).alias("m")
    nodes = clean.groupBy("label", "dims", "digest").agg(first, F.count("*").alias("n"))
    return rows.select("vec_id"), clean.drop("vec"), cut(nodes.select("label", "dims", "digest", F.col("m.vec_id").alias("node"), "n", F.col("m.vec").alias("vec")))


def pairs_looked_at(vectors: DataFrame, least: float = 0.93, id_col: str = "vec_id", vector_col: str = "embedding", label_col: str = "label", lists: int | None = None, block: int = BLOCK) -> tuple[int, int]:
    """Pairs of distinct vectors whose table distance is looked up, and all pairs of one label."""
    _, _, nodes = _nodes(vectors, id_col, vector_col, label_col)
    looked = _found(nodes, least, lists, block).agg(F.sum("looked")).first()[0]
    every = nodes.groupBy("label", "dims").count().agg(F.sum(F.col("count") * (F.col("count") - 1) / 2)).first()[0]
    return int(looked or 0), int(every or 0)


def near_vectors(vectors: DataFrame, least: float = 0.93, id_col: str = "vec_id", vector_col: str = "embedding", label_col: str = "label", lists: int | None = None, block: int = BLOCK) -> DataFrame:
    """(vec_id, n_links, component_id, kept): vectors of one label linked by cosines of at least ``least``."""
    ids, clean, nodes = _nodes(vectors, id_col, vector_col, label_col)
    found = _found(nodes, least, lists, block).where("node is not null")
    totals = found.groupBy("node").agg(F.sum("n").alias("links"))
    joined = components(found.select("node", "other"))
    classes = nodes.select("label", "dims", "digest", "node", F.col("n").alias("copies")).join(totals, "node", "left").join(joined, "node", "left")
    classes = cut(classes.select("label", "dims", "digest", (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("links"), F.coalesce("component", "node").alias("component")))
    by_id = clean.join(classes, ["label", "dims", "digest"]).select("vec_id", "links", "component")
    out = ids.exceptAll(by_id.select("vec_id")).select("vec_id", F.lit(0).cast("long").alias("links"), F.col("vec_id").alias("component")).unionByName(by_id)
    real = lambda c: F.when(F.col(c) != MISSING_ID, F.col(c))
    return out.select(real("vec_id").alias("vec_id"), F.col("links").alias("n_links"), real("component").alias("component_id"), (F.col("vec_id") == F.col("component")).alias("kept"))
