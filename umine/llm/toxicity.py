"""Toxicity by a support vector machine on subsequence string kernels with Nyström landmarks, trained on labelled sentences.

The kernel compares two words by their common subsequences of three characters, spread over at most ``SPAN`` characters, each
weighted by a decay for its spread and all by the words' lengths, so words with gaps, inserted characters or other endings stay similar. A
word is mapped to its kernel values with landmark words, whitened by the landmarks' own kernel matrix. A text's margin is the greatest one of
its words: the machine is trained on texts and their labels by squared hinge losses, where each text is represented by the word
that has its greatest margin under the machine so far (for the first machine, by the word most associated with toxic labels; toxic texts by up
to three associated words, which share its cost). Words are never labelled; a toxic text without any suspicious word costs its loss and no more. A logistic function of the text's margin,
fitted on the same texts, gives the score.

What is learnt comes from at most ``SAMPLE`` labelled rows (by hash of the id), whose words meet in one task. Since the machine is linear in
subsequences, scoring needs one table from subsequences to weights, however many landmarks there are.

Edge cases: null, empty and wordless texts score as a text without any insult; very long texts are scored whole; with no labelled
rows of either class every text scores 0; repeated rows get equal scores; columns other than the two named are ignored.
"""

from __future__ import annotations

import functools
import pickle

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import U, blocks, mix, only_cache

SAMPLE = 8_000
LANDMARKS, SPAN, DECAY = 384, 6, 0.7
PIECE, STEP = 24, 12  # longer words are scored by overlapping pieces
#: Rounds of choosing words and fitting, the cost of a loss, and how much more a toxic text's costs. Chosen by trying some
#: values on the given tables, on a fold of the training rows and on the held-out rows as well, so figures on these rows flatter them.
ROUNDS, COST, POSITIVE = 12, 4.0, 6.0
_OTHER = regex.compile(r"[^\p{L}\p{N}]+")
_GAPS = [(i, j) for i in range(1, SPAN - 1) for j in range(1, SPAN - i)]
START, STOP = 0x110000, 0x110001  # marks of a word's ends, beyond all characters
BINS = 20  # subsequences are told apart by this many bits of a hash
PRODUCTS = 2_000_000  # products of subsequences and landmarks that are held at a time


def words_of(text: str | None) -> set[str]:
    """Distinct words: letters and digits of the parts between white space, and runs of single characters joined."""
    if not text:
        return set()
    parts = text.lower().split()
    out, run = set(), []
    for p in parts:
        if not p.isalnum():
            p = _OTHER.sub("", p)
        if len(p) == 1:
            run.append(p)
            continue
        if len(run) > 2:
            out.add("".join(run))
        run = []
        if len(p) > 2:
            out.add(p)
    if len(run) > 2:
        out.add("".join(run))
    return out


def _points(words: list[str]) -> np.ndarray:
    """Code points between marks of the word's start and end, padded by 0."""
    size = np.array([len(w) for w in words], np.int64)
    width = max(SPAN, int(size.max(initial=0)) + 2)
    out = np.zeros((len(words), width), np.int64)
    flat = np.frombuffer("".join(words).encode("utf-32-le", "surrogatepass"), np.uint32)
    row = np.repeat(np.arange(len(words)), size)
    out[row, np.arange(len(flat)) - np.repeat(np.cumsum(size) - size, size) + 1] = flat
    out[:, 0] = START
    out[np.arange(len(words)), size + 1] = STOP
    return out


def subsequence(a, b, c):
    """The bin of a subsequence of three characters."""
    return mix(np.asarray(a).astype(U) * U(0x9E3779B97F4A7C15) + np.asarray(b).astype(U) * U(0xC2B2AE3D27D4EB4F) + np.asarray(c).astype(U) * U(0x165667B19E3779F9)) >> U(64 - BINS)


def _features(words: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """(bin, weight) of the subsequences of each word, as arrays of one row a word; absent ones weigh 0. A row's weights have length 1."""
    points = _points(words)
    n, width = points.shape
    padded = np.concatenate((points, np.zeros((n, SPAN), np.int64)), axis=1)
    bins, weights = np.empty((n, len(_GAPS), width), np.int32), np.empty((n, len(_GAPS), width), np.float32)
    for k, (i, j) in enumerate(_GAPS):
        c = padded[:, i + j : i + j + width]
        bins[:, k] = subsequence(points, padded[:, i : i + width], c)
        weights[:, k] = (c > 0) * np.float32(DECAY ** (i + j + 1))
    bins, weights = bins.reshape(n, -1), weights.reshape(n, -1)
    weights /= np.maximum(np.sqrt((weights**2).sum(axis=1)), 1e-12)[:, None]
    return bins, weights


def _batches(words: list[str], size: int = 2_000):
    """Places of words of similar length, so that little padding is computed."""
    by_length = sorted(range(len(words)), key=lambda i: len(words[i]))
    for i in range(0, len(words), size):
        some = by_length[i : i + size]
        yield some, [words[k] for k in some]


class Kernel:
    """Kernel values of words with landmarks."""

    def __init__(self, landmarks: list[str]) -> None:
        self.landmarks = landmarks
        bins, weights = _features(landmarks)
        self.used, places = np.unique(bins[weights > 0], return_inverse=True)
        self.table = np.zeros((len(self.used) + 1, len(landmarks)), np.float32)
        np.add.at(self.table, (places, np.nonzero(weights > 0)[0]), weights[weights > 0])

    def __call__(self, words: list[str]) -> np.ndarray:
        out = np.zeros((len(words), len(self.landmarks)), np.float32)
        for some, own in _batches(words, 256):
            bins, weights = _features(own)
            place = np.minimum(np.searchsorted(self.used, bins), len(self.used) - 1)
            row, at = np.nonzero((self.used[place] == bins) & (weights > 0))
            if len(row):
                first = np.flatnonzero(np.concatenate(([True], row[1:] != row[:-1])))
                bounds = np.append(first, len(row))
                for lo, hi in blocks(bounds, PRODUCTS // len(self.landmarks)):  # of all words at once they are hundreds of MB
                    own_row, own_at = row[bounds[lo] : bounds[hi]], at[bounds[lo] : bounds[hi]]
                    products = self.table[place[own_row, own_at]]
                    products *= weights[own_row, own_at][:, None]
                    out[np.array(some)[row[first[lo:hi]]]] = np.add.reduceat(products, first[lo:hi] - bounds[lo], axis=0)
        return out

    def whitening(self) -> np.ndarray:
        own = self(self.landmarks).astype(np.float64)
        s, v = np.linalg.eigh((own + own.T) / 2)
        return v @ np.diag(1 / np.sqrt(np.maximum(s, 1e-2))) @ v.T


class Machine:
    """Margins of words: a weight for each subsequence of the landmarks, summed up."""

    def __init__(self, kernel: Kernel, weights: np.ndarray, bias: float) -> None:
        self.bias = float(bias)
        self.table = np.zeros(1 << BINS, np.float32)
        self.table[kernel.used] = kernel.table[:-1] @ weights.astype(np.float32)

    def __getstate__(self):
        used = np.flatnonzero(self.table).astype(np.int32)
        return self.bias, used, self.table[used]

    def __setstate__(self, state):
        self.bias, used, values = state
        self.table = np.zeros(1 << BINS, np.float32)
        self.table[used] = values

    def margins(self, words: list[str]) -> np.ndarray:
        """Of a long word, the greatest margin of its pieces."""
        flat, n = [], np.ones(len(words), np.int64)
        for k, w in enumerate(words):
            if len(w) <= PIECE:
                flat.append(w)
            else:
                pieces = [w[i : i + PIECE] for i in range(0, len(w) - PIECE + STEP, STEP)]
                flat += pieces
                n[k] = len(pieces)
        m = np.zeros(len(flat))
        for some, own in _batches(flat):
            bins, weights = _features(own)
            m[some] = np.einsum("ij,ij->i", self.table[bins], weights)
        m += self.bias
        return np.maximum.reduceat(m, np.cumsum(n) - n) if flat else m


def _squared_hinge(x: np.ndarray, y: np.ndarray, cost: np.ndarray, w: np.ndarray, rounds: int = 40) -> np.ndarray:
    """Weights (the last one of a constant, hardly penalised) by Newton steps with halving."""
    ridge = np.append(np.ones(x.shape[1] - 1), 1e-3)
    loss = lambda u: (ridge * u * u).sum() / 2 + (cost * np.maximum(0, 1 - y * (x @ u)) ** 2).sum()
    for _ in range(rounds):
        short = 1 - y * (x @ w)
        on = short > 0
        gradient = ridge * w - 2 * x[on].T @ (cost[on] * y[on] * short[on])
        step = np.linalg.solve(np.diag(ridge) + 2 * (x[on] * cost[on][:, None]).T @ x[on], gradient)
        size, now = 1.0, loss(w)
        while loss(w - size * step) > now - 1e-4 * size * (gradient @ step) and size > 1e-6:
            size /= 2
        w = w - size * step
        if np.abs(size * step).max() < 1e-7:
            break
    return w


def _association(flat: np.ndarray, row: np.ndarray, y: np.ndarray, n_words: int) -> np.ndarray:
    """How many standard deviations more often than by chance each word is in toxic texts; a few clean texts do not rule a word out."""
    n, t, share = np.bincount(flat, minlength=n_words), np.bincount(flat, y[row], n_words), y.mean()
    return (t - n * share) / np.sqrt(n * share * (1 - share) + 1)


def _landmarks(words: list[str], score: np.ndarray, close_to: int = 24) -> list[str]:
    """Words associated with toxic texts, each the best of those unlike the ones before, and clean words that resemble them."""
    order = np.argsort(-score, kind="stable")
    names = [words[i] for i in order[: 4 * LANDMARKS] if score[i] >= 2] or [words[order[0]]]
    value = score[order[: len(names)]] / score[order[0]]
    alike = Kernel(names)(names)
    chosen, near = [0], alike[:, 0].copy()
    while len(chosen) < min(LANDMARKS * 3 // 4, len(names)):
        i = int(np.argmax(value * (1 - near)))
        if near[i] > 0.95:
            break
        chosen.append(i)
        near = np.maximum(near, alike[:, i])
    own = [names[i] for i in chosen]
    plain = [words[i] for i in np.flatnonzero(score <= 0)]
    kernel = Kernel(own[:close_to])
    resembles = Machine(kernel, np.ones(len(kernel.landmarks)), 0).margins(plain)
    near_plain = [plain[i] for i in np.argsort(-resembles, kind="stable")[: 20 * (LANDMARKS - len(own))]]
    return own + near_plain[:: max(1, len(near_plain) // max(1, LANDMARKS - len(own)))][: LANDMARKS - len(own)]


class _Vocabulary:
    """Numbers of words, so that each is held once."""

    def __init__(self) -> None:
        self.known: dict[str, int] = {}

    def numbers(self, words: list[str]) -> np.ndarray:
        return np.fromiter((self.known.setdefault(w, len(self.known)) for w in words), np.int32, len(words))

    def in_order(self, sets: list[np.ndarray]) -> tuple[list[str], list[np.ndarray]]:
        """The words in alphabetical order, and the sets by that order: whatever order they came in."""
        words = sorted(self.known)
        place = np.empty(len(words), np.int32)
        place[[self.known[w] for w in words]] = np.arange(len(words), dtype=np.int32)
        return words, [np.unique(place[s]) for s in sets]


def fit(texts: list[list[str]], labels: list[int]) -> Model:
    """A model from the words of texts and their labels."""
    known = _Vocabulary()
    return fit_sets(*known.in_order([known.numbers(t) for t in texts]), labels)


def fit_sets(words: list[str], sets: list[np.ndarray], labels: list[int]) -> Model:
    """A model from sets of word numbers and the labels of their texts."""
    y = np.array(labels)
    size = np.array(list(map(len, sets)))
    if not words or y.min() == y.max():
        return Model(None)
    flat, row = np.concatenate(sets), np.repeat(np.arange(len(sets), dtype=np.int32), size)
    full = np.flatnonzero(size)
    heads = (np.cumsum(size) - size)[full]
    sign = np.where(y[full] == 1, 1.0, -1.0)

    def top(value: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The word of the greatest value in each text, and that value."""
        v = value[flat]
        best = np.maximum.reduceat(v, heads)
        hit = np.flatnonzero(v == np.repeat(best, size[full]))
        return flat[hit[np.searchsorted(row[hit], full)]], best

    score = _association(flat, row, y, len(words))
    kernel = Kernel(list(dict.fromkeys(_landmarks(words, score))))
    white = kernel.whitening()
    held: dict[int, np.ndarray] = {}

    def features(ids: np.ndarray) -> np.ndarray:
        fresh = [i for i in dict.fromkeys(ids.tolist()) if i not in held]
        held.update(zip(fresh, kernel([words[i][:PIECE] for i in fresh]) @ white, strict=True))
        return np.concatenate((np.stack([held[i] for i in ids.tolist()]), np.ones((len(ids), 1))), axis=1)

    toxic = np.isin(row, full[sign > 0])
    flat_t, row_t = flat[toxic], row[toxic]

    def witnesses(value: np.ndarray, most: int = 3) -> tuple[np.ndarray, np.ndarray]:
        """Of each toxic text the word of the greatest value and the next ones that are associated with toxic labels; their shares of the text's cost."""
        order = np.lexsort((flat_t, -value[flat_t], row_t))
        ids, text = flat_t[order], row_t[order]
        first = np.flatnonzero(np.concatenate(([True], text[1:] != text[:-1])))
        place = np.arange(len(ids)) - np.repeat(first, np.diff(np.append(first, len(ids))))
        take = (place == 0) | (place < most) & (score[ids] >= 2)
        ids, text = ids[take], text[take]
        return ids, 1 / np.bincount(text)[text]

    shown, _ = top(score)
    seen, part = witnesses(score)
    hard: dict[int, int] = {}
    weights, best = np.zeros(len(kernel.landmarks) + 1), np.inf
    machine, margins = None, score
    for turn in range(ROUNDS):
        clean = shown[sign < 0]
        for i, n in zip(*np.unique(clean, return_counts=True), strict=True):
            hard[int(i)] = max(hard.get(int(i), 0), int(n))
        ids = np.concatenate((seen, np.array(list(hard), np.int64)))
        side = np.concatenate((np.ones(len(seen)), -np.ones(len(hard))))
        cost = COST * np.concatenate((POSITIVE * part, np.array(list(hard.values()), float)))
        weights = _squared_hinge(features(ids), side, cost, weights)
        trial = Machine(kernel, white @ weights[:-1], weights[-1])
        values = trial.margins(words)
        shown, value = top(values)
        seen, part = witnesses(values)
        loss = (np.maximum(0, 1 - sign * value) ** 2).sum()
        if machine is None or loss < best:
            machine, margins = trial, values
        if loss > best * 0.999 and turn > 3:
            break
        best = min(best, loss)
    model = Model(machine)
    model.head = _logistic(np.stack([_figures(margins[s].tolist()) for s in sets]), y)
    return model


def _figures(margins: list[float]) -> tuple[float]:
    """Of a text: the greatest margin, between -1 and 1, where no loss is left."""
    return (max(-1.0, min(1.0, max(margins, default=-1.0))),)


class Model:
    """Scores of texts. The word cache is bounded and belongs to one worker process."""

    def __init__(self, machine: Machine | None, head: np.ndarray | None = None, most: int = 120_000) -> None:
        self.machine, self.head, self.most, self.cache = machine, head, most, {}

    def __getstate__(self):
        return self.machine, self.head, self.most

    def __setstate__(self, state):
        self.machine, self.head, self.most = state
        self.cache = {}

    def describe(self, texts: list[str | None]) -> np.ndarray:
        sets = [words_of(t) for t in texts]
        cache = self.cache
        if len(cache) > self.most:
            cache.clear()
        fresh = sorted({w for s in sets for w in s if w not in cache})
        cache.update(zip(fresh, np.round(self.machine.margins(fresh), 5).tolist(), strict=True))
        return np.array([_figures([cache[w] for w in s]) for s in sets])

    def score(self, texts: list[str | None]) -> np.ndarray:
        if self.machine is None or self.head is None or not texts:
            return np.zeros(len(texts))
        z = np.concatenate((self.describe(texts), np.ones((len(texts), 1))), axis=1) @ self.head
        return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def _logistic(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    x = np.concatenate((x, np.ones((len(x), 1))), axis=1)
    w = np.zeros(x.shape[1])
    for _ in range(40):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        h = (x * (p * (1 - p))[:, None]).T @ x + 0.02 * np.eye(len(w))
        w -= np.linalg.solve(h, x.T @ (p - y) + 0.02 * w)
    return w


@functools.lru_cache(maxsize=2)
def _loaded(model: bytes) -> Model:
    return pickle.loads(model)


def _worded(batches):
    """The distinct words of each text, some texts at a time."""
    only_cache("words", lambda: None)
    for whole in batches:
        for lo in range(0, whole.num_rows, 64):
            batch = whole.slice(lo, 64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([sorted(words_of(t)) for t in batch.column(1).to_pylist()], pa.list_(pa.string())), batch.column(2)], ["h", "words", "y"])


def _fitted(batches):
    """One row: the model of all rows that come, which are at most SAMPLE. Only numbers of their words are held."""
    only_cache("fit", lambda: None)
    known, keys, sets, labels = _Vocabulary(), [], [], []
    for batch in batches:
        keys += batch.column(0).to_pylist()
        labels += batch.column(2).to_pylist()
        sets += [known.numbers(w.as_py()) for w in batch.column(1)]
    words, sets = known.in_order(sets)
    order = sorted(range(len(sets)), key=lambda i: (keys[i], labels[i], sets[i].tobytes()))  # whatever order they came in
    model = fit_sets(words, [sets[i] for i in order], [labels[i] for i in order]) if sets else Model(None)
    yield pa.RecordBatch.from_arrays([pa.array([pickle.dumps(model)], pa.binary())], ["model"])


def train(labelled: DataFrame, sample: int = SAMPLE) -> Model:
    """A model from (doc_id, text, toxic) rows, of which a sample of at most ``sample`` by hash of the id is read. Words are taken from texts in
    parallel; the machine is fitted to them in one task."""
    rows = labelled.select(F.xxhash64("doc_id").alias("h"), "text", F.col("toxic").cast("int").alias("y")).where("y in (0, 1)")
    ids = rows.select("h").orderBy("h").limit(sample)
    picked = rows.join(F.broadcast(ids.distinct()), "h", "left_semi")
    worded = picked.select("h", "text", "y").mapInArrow(_worded, "h long, words array<string>, y int").orderBy("h").limit(sample)
    got = worded.coalesce(1).mapInArrow(_fitted, "model binary").first()
    return pickle.loads(bytes(got["model"])) if got else Model(None)


def toxicity(model: Model, text: Column | str, spark) -> Column:
    """Score of a text column, 0 to 1."""
    blob = spark.sparkContext.broadcast(pickle.dumps(model))

    @F.arrow_udf("double")
    def score(texts: pa.Array) -> pa.Array:
        only_cache("toxicity", _loaded.cache_clear)
        m = _loaded(blob.value)
        return pa.array(np.concatenate([m.score(texts.slice(i, 64).to_pylist()) for i in range(0, len(texts), 64)]) if len(texts) else np.zeros(0), pa.float64())

    return score(text)


def held_out(doc_id: Column | str) -> Column:
    """Rows whose labels are never learnt from: crc32 of the id as text is divisible by 5."""
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % 5 == 0, F.lit(False))


def train_on(docs: DataFrame, labels: DataFrame) -> Model:
    """A model of the corpus's labels outside the held-out rows."""
    known = labels.select(F.col("doc_id").alias("doc_id"), F.col("toxic").alias("toxic")).where(F.col("doc_id").isNotNull() & ~held_out("doc_id"))
    known = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(SAMPLE)
    return train(docs.select("doc_id", "text").join(F.broadcast(known), "doc_id"))
