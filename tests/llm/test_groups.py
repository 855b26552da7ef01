"""Near-duplicates, embeddings, URLs, decontamination, toxicity and the pipeline."""

import datetime as dt
import pickle
import random
import re
import tracemalloc
import zlib

import duckdb
import numpy as np
import pyarrow as pa
import pytest
import regex
from pyspark.sql import functions as F
from umine.llm import common, decontaminate, embeddings, near_dup, queries, toxicity, urls

WORD = re.compile(r"[^\x20\x09-\x0D]+")
ASCII_LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def _roots(nodes, links):
    root = {n: n for n in nodes}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in links:
        a, b = find(a), find(b)
        root[max(a, b)] = min(a, b)
    return {n: find(n) for n in nodes}


def brute_near(rows, percent):
    sets = []
    for _, t in rows:
        w = WORD.findall((t or "").translate(ASCII_LOWER))
        sets.append(frozenset(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))) if w else frozenset())
    links = []
    for i, a in enumerate(sets):
        for j in range(i):
            b = sets[j]
            if a and b and min(len(a), len(b)) * 100 >= percent * max(len(a), len(b)):
                both = len(a & b)
                if 100 * both >= percent * (len(a) + len(b) - both):
                    links.append((rows[i][0], rows[j][0]))
    root = _roots({i for i, _ in rows}, links)
    return sorted((i, len(s), root[i], root[i] == i) for (i, _), s in zip(rows, sets))


def near_rows(df, percent):
    return sorted((r.doc_id, r.n_shingles, r.component_id, r.kept) for r in near_dup.near_duplicates(df, percent).collect())


def test_near_duplicates_against_all_pairs(spark, data):
    docs = spark.read.parquet(f"{data}/documents.parquet")
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    for percent in (80, 85):
        assert near_rows(docs, percent) == brute_near(rows, percent)


def test_near_duplicates_in_a_dense_region(spark):
    rng = random.Random(2)
    vocab = [f"w{i}" for i in range(400)]
    seed = [rng.choice(vocab) for _ in range(150)]
    rows = []
    for i in range(400):
        w = list(seed)
        for _ in range(rng.randint(0, 3)):
            w[rng.randrange(len(w))] = rng.choice(vocab)
        rows.append((i * 3 + 1, " ".join(w)))
    rows += [(5000 + i, " ".join(rng.choice(vocab) for _ in range(40))) for i in range(30)]
    df = spark.createDataFrame([(i, t, "x") for i, t in rows], "doc_id long, text string, node string")
    assert near_rows(df, 85) == brute_near(rows, 85)


def test_near_duplicates_in_a_dense_region_larger_than_a_block(spark):
    rng = random.Random(5)
    hot = [f"hot{i}" for i in range(70)]
    rows = []
    for i in range(600):
        w = hot + [f"own{i}x{k}" for k in range(16)] + [f"group{i % 3}x{k}" for k in range(20)]
        rows.append((i, " ".join(w)))
        if i % 10 == 0:
            w[72] = f"changed{i}"
            rows.append((10_000 + (i * 7919) % 600, " ".join(w)))
    rng.shuffle(rows)
    df = spark.createDataFrame(rows, "doc_id long, text string")
    want = brute_near(rows, 85)
    assert sum(not kept for *_, kept in want) == 60
    for block in (16, 16_384):
        got = near_dup.near_duplicates(df, 85, block=block)
        assert sorted((r.doc_id, r.n_shingles, r.component_id, r.kept) for r in got.collect()) == want


def test_grid_joins_every_probe_with_its_whole_region(spark):
    members = [("r", i, i if i % 3 else -1) for i in range(200)] + [("s", i, 0) for i in range(50)]
    cells = near_dup._grid(spark.createDataFrame([(*m, 5) for m in members], "region string, node long, component long, n long"), 16).collect()
    together = {}
    for c in cells:
        together.setdefault((c.region, c["cell"]), ([], []))[c.probe].append(c.node)
    met = [(p, q) for held, probes in together.values() for p in probes for q in held]
    assert len(met) == len(set(met)) and set(met) == {(p, q) for p in range(200) if p % 3 for q in range(200)}
    assert {r for r, _ in together} == {"r"} and max(len(h) for h, _ in together.values()) < 60


def test_near_duplicate_edges(spark, edge_docs):
    rows = [(r.doc_id, r.text) for r in edge_docs.where("doc_id is not null").collect()]
    assert near_rows(edge_docs.where("doc_id is not null"), 85) == brute_near(rows, 85)
    got = near_dup.near_duplicates(edge_docs).where("doc_id is null").collect()
    assert len(got) == 2 and all(r.component_id is None and r.kept for r in got)
    assert near_dup.near_duplicates(edge_docs.limit(0)).count() == 0


def test_components_of_paths_and_stars(spark):
    rng = random.Random(4)
    links = [(i, i + 1) for i in range(300)] + [(1000, 1000 + i) for i in range(1, 200)] + [(2000 + rng.randrange(60), 2000 + rng.randrange(60)) for _ in range(45)]
    rng.shuffle(links)
    want = _roots({x for l in links for x in l if l[0] != l[1]}, links)
    got = dict(map(tuple, common.components(spark.createDataFrame(links, "a long, b long").repartition(7)).collect()))
    assert got == want


def _duck(data, sql):
    c = duckdb.connect()
    for t in ("documents", "embeddings", "pages", "benchmark", "labels"):
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{data}/{t}.parquet'")
    r = c.execute(sql)
    names = [d[0] for d in r.description]
    return sorted(map(str, ({n: row[i] for i, n in enumerate(names)}.items() for row in r.fetchall())))


@pytest.mark.parametrize("name", ["op3_pq_embeddings", "op7_temporal_urls"])
def test_sql_forms(spark, data, name):
    df = queries.queries()[name](spark, data)
    names = df.columns
    sql = f"SELECT {', '.join(names)} FROM ({queries.oracle_sql()[name]})"
    assert sorted(str({n: r[n] for n in names}.items()) for r in df.collect()) == _duck(data, sql)


def test_embeddings_against_all_pairs(spark):
    rng = np.random.default_rng(1)
    rows = []
    for g in range(12):
        c = rng.normal(size=24)
        for k in range(rng.integers(1, 40)):
            rows.append((len(rows) * 2, (c + rng.normal(size=24) * rng.uniform(0, 0.5)).tolist(), int(g % 3)))
    rows += [(r[0] + 10_001, r[1], r[2]) for r in rows[:25]] + [(-5, rows[0][1], rows[0][2])] * 2
    bad = [(90_001, None, 1), (90_002, [0.0] * 24, 1), (90_003, [float("nan")] * 24, 1), (90_004, rows[0][1], None), (90_005, [None, 1.0], 1), (90_006, [], 1), (90_007, [float("inf")] * 24, 1)]
    df = spark.createDataFrame([(*r, 0) for r in rows + bad], "vec_id long, embedding array<double>, label int, node int")
    x = np.array([r[1] for r in rows])
    x /= np.linalg.norm(x, axis=1)[:, None]
    links = [(i, j) for i in range(len(rows)) for j in range(len(rows)) if i != j and rows[i][2] == rows[j][2] and x[i] @ x[j] >= 0.93]
    root = _roots({r[0] for r in rows}, [(rows[i][0], rows[j][0]) for i, j in links])
    n = [sum(i == k for i, _ in links) for k in range(len(rows))]
    want = sorted([(r[0], n[k], root[r[0]], root[r[0]] == r[0]) for k, r in enumerate(rows)] + [(r[0], 0, r[0], True) for r in bad])
    for lists, block in ((1, 8_192), (9, 8_192), (9, 40)):
        assert sorted(map(tuple, embeddings.near_vectors(df, lists=lists, block=block).collect())) == want
    assert embeddings.near_vectors(df.limit(0)).count() == 0
    assert embeddings.near_vectors(df.where("vec_id > 90000 and vec_id < 90003")).count() == 2


def test_embeddings_of_many_lengths(spark):
    rows = [(10 * d + k, [1.0 + k * 0.01 * (i == 0) for i in range(d)], 1) for d in range(1, 290) for k in (1, 2)]
    got = embeddings.near_vectors(spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")).collect()
    assert sorted(map(tuple, got)) == sorted((i, 1, i // 10 * 10 + 1, i % 10 == 1) for i, _, _ in rows)


def test_recall_of_pairs_at_the_threshold(spark):
    rng = np.random.default_rng(6)
    x = rng.normal(size=(4_000, 64))
    x /= np.linalg.norm(x, axis=1)[:, None]
    v = rng.normal(size=x.shape)
    v -= (v * x).sum(axis=1)[:, None] * x
    v /= np.linalg.norm(v, axis=1)[:, None]
    c = rng.uniform(0.9301, 0.94, len(x))[:, None]
    y = c * x + np.sqrt(1 - c * c) * v
    df = spark.createDataFrame([(2 * i, a.tolist(), 1) for i, a in enumerate(x)] + [(2 * i + 1, a.tolist(), 1) for i, a in enumerate(y)], "vec_id long, embedding array<double>, label int")
    got = embeddings.near_vectors(df).collect()
    assert sum(r.vec_id % 2 and r.component_id == r.vec_id - 1 and r.n_links == 1 for r in got) >= 0.999 * len(x)
    looked, every = embeddings.pairs_looked_at(df)
    assert looked < 0.2 * every


def test_repeated_list_entries_are_one(spark):
    rows = [("A.b", True, 1), ("a.b", True, 1), ("a.b", True, 3), ("a.b", False, 3), ("a.b", True, 5), ("a.b", None, 7), (None, True, 1), ("c.d", True, None)]
    e = spark.createDataFrame(rows, "pattern string, listed boolean, at int")
    assert sorted(map(tuple, urls.intervals(e).collect())) == [("a.b", 1, 3), ("a.b", 5, 7)]


def test_urls_as_of(spark):
    day = lambda n: dt.date(2024, 1, n)
    entries = [("Bad.example.com", True, day(3)), ("bad.example.com", False, day(6)), ("bad.example.com", True, day(9)), ("example.org", True, day(2)), ("example.org/path", True, day(5)), (None, True, day(1)), ("x.example", True, None), ("tie.example", True, day(4)), ("tie.example", False, day(4))]
    pages = [(1, "http://a.bad.example.com/x", day(2)), (2, "http://a.BAD.example.com./x", day(3)), (3, "https://u:p@bad.example.com:8080/", day(6)), (4, "https://bad.example.com", day(12)), (5, "http://www.example.org/path/y", day(5)), (6, "http://notbad.example.com/", day(4)), (7, None, day(4)), (8, "no url", day(4)), (9, "http://example.org/Path?q", None), (10, "http://example.org/Path?q", day(7)), (10, "http://example.org/Path?q", day(7)), (11, "http://tie.example/", day(9)), (None, "http://bad.example.com/", day(4))]
    e = spark.createDataFrame(entries, "pattern string, listed boolean, at date")
    p = spark.createDataFrame([(*x, "c") for x in pages], "page_id long, url string, fetched date, host string")
    want = {1: (False, None), 2: (True, "bad.example.com"), 3: (False, None), 4: (True, "bad.example.com"), 5: (True, "example.org"), 6: (False, None), 7: (False, None), 8: (False, None), 9: (False, None), 10: (True, "example.org/path"), 11: (False, None), None: (True, "bad.example.com")}
    big, urls.BROADCAST_ROWS = urls.BROADCAST_ROWS, 0
    try:
        shuffled = urls.filter_captures(p, e).collect()
    finally:
        urls.BROADCAST_ROWS = big
    for got in (urls.filter_captures(p, e).collect(), shuffled):
        assert len(got) == len(pages)
        assert all((r.blocked, r.rule) == want[r.page_id] for r in got), got
    assert urls.filter_captures(p, e.limit(0)).where("blocked").count() == 0
    assert urls.filter_captures(p.limit(0), e).count() == 0


def _canonical(text):
    """Canonical words and the words behind each."""
    text = (text or "").translate({k: " " for k in range(1, 6)})
    text = regex.sub(r"(?<=[\p{L}\p{N},;:]\s)(?=\p{Lu}\p{Ll})", "\1", text)
    text = regex.sub(r"(?<=\p{N})[.,](?=\p{N})", "", text)
    out, behind = [], []
    for w in regex.findall("[\\p{L}\\p{N}\1]+", text):
        w = w.lower()
        kind = decontaminate.NAME if w[0] == "\1" else decontaminate.NUMBER if regex.fullmatch(r"\p{N}+", w) else w
        if kind in (decontaminate.NAME, decontaminate.NUMBER) and out and out[-1] == kind:
            behind[-1] += " " + w
        else:
            out.append(kind)
            behind.append(w)
    i = 1
    while i < len(out):
        if out[i - 1] == decontaminate.NUMBER and out[i] in decontaminate.UNITS:
            out[i] = decontaminate.UNIT
            if out[i + 1 : i + 2] == ["per"] and i + 2 < len(out) and out[i + 2] in decontaminate.UNITS:
                behind[i] += " per " + out[i + 2]
                del out[i + 1 : i + 3], behind[i + 1 : i + 3]
        i += 1
    return out, behind


def brute_leaks(docs, items, coverage=0.6):
    """Every offset of every item that has a common run of a block with a word that is no placeholder."""
    kinds = (decontaminate.NUMBER, decontaminate.NAME, decontaminate.UNIT)
    parsed = [(k, *_canonical(t)) for k, t in items]
    found = set()
    for d, text in docs:
        w, behind = _canonical(text)
        grams = {}
        for size in range(1, decontaminate.BLOCK + 1):
            for i in range(len(w) - size + 1):
                grams.setdefault(tuple(w[i : i + size]), []).append(i)
        for k, iw, item_behind in parsed:
            n = len(iw)
            size = n if n < decontaminate.BLOCK else max(1, min(decontaminate.BLOCK, n // 2))
            runs = {}
            for j in range(n - size + 1 if n else 0):
                if any(x not in kinds for x in iw[j : j + size]):
                    for i in grams.get(tuple(iw[j : j + size]), ()):
                        lo, hi = runs.get(i - j, (j, j + size))
                        runs[i - j] = min(lo, j), max(hi, j + size)
            places, last = [], None
            for at in sorted(runs):
                if last is None or at - last > max(2, int(np.floor(n * (1 - coverage) / 2))):
                    places.append([])
                places[-1].append((runs[at][0] - runs[at][1], at, *runs[at]))
                last = at
            for place in places:
                place.sort()
                main, agree = place[0][1], []
                for j in range(n):
                    for _, at, lo, hi in place:
                        if 0 <= j + at < len(w) and iw[j] == w[j + at] and (at == main or lo - size <= j < hi + size):
                            agree.append((j, j + at))
                            break
                pairs = {(item_behind[j], behind[i]) for j, i in agree if iw[j] in kinds}
                if len(agree) >= np.ceil(n * coverage) and len(pairs) == len({x for x, _ in pairs}):
                    found.add((d, k, main + 1))
    return found


def leak_rows(docs, items):
    return {(r.doc_id, r.item_id, r["at"]) for r in decontaminate.leaks(docs, items).collect()}


def test_canonical_words_and_their_slots(spark, data):
    texts = [r.text for r in spark.read.parquet(f"{data}/documents.parquet").collect()] + ["to Maria Lopez and back, 1 000 times 3rd at 15 km per hour", "12, 13 14x Abc Def 1.5 kg per x", "a Bb 7 Cc 8 9 km km", "", None, "\1\2 5 \5 é"]
    df = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "i int, text string")
    m = decontaminate.marked("text")
    for r in df.select("text", decontaminate.template(m).alias("w"), decontaminate.slots(m).alias("s")).collect():
        words, behind = _canonical(r.text)
        assert (r.w or []) == words and [regex.sub("[\1\2]", "", x).replace("\4", " ") for x in r.s or []] == [x.replace("\1", "") for x in behind]


def test_leaks(spark, data, edge_docs):
    items = [(1, "Alice walks 12 km per day from the river to the mill and back, so how far does Alice walk in 3 weeks?"), (2, "short one"), (3, None)]
    docs = [(1, "intro words here. Bob walks 15 km per day from the river to the mill and back, so how far does Bob walk in 7 weeks? and more"), (2, "pre Alice walks 12 km per day from the river to the mill and back, so how far does Bob walk in 3 weeks?"), (3, "and Zoe walks 1,500.5 miles per day from the river to the mill and back, so how far does Yan walk in 4 days?"), (4, "nothing of the kind " * 30), (5, None), (6, "")]
    b = spark.createDataFrame([(*i, 1) for i in items], "item_id long, text string, doc_id int")
    d = spark.createDataFrame([(*x, 1) for x in docs], "doc_id long, text string, item_id int")
    rows = decontaminate.leaks(d, b).collect()
    assert {(r.doc_id, r.item_id, r["at"]) for r in rows} == brute_leaks(docs, items)
    assert {r.doc_id for r in rows} >= {1} and 4 not in {r.doc_id for r in rows}
    assert next(r for r in rows if r.doc_id == 1).n_changed > 0
    given = [(r.doc_id, r.text) for r in spark.read.parquet(f"{data}/documents.parquet").collect()]
    bench = [(r.item_id, r.text) for r in spark.read.parquet(f"{data}/benchmark.parquet").collect()]
    rows = queries.op9_template_leaks(spark, data).collect()
    assert {(r.doc_id, r.item_id, r["at"]) for r in rows} == brute_leaks(given, bench)
    assert {(i, k) for i, t in given for k, x in bench if x in t} <= {(r.doc_id, r.item_id) for r in rows}
    assert decontaminate.leaks(edge_docs, b).count() == 0 and decontaminate.leaks(d.limit(0), b).count() == 0 and decontaminate.leaks(d, b.limit(0)).count() == 0


def test_leaks_at_every_alignment_and_of_short_items(spark):
    items = [(1, "seven green lamps hang over doors"), (2, "every old boat in this harbour needs paint"), (3, "Pay 5 km, Ann, 6 km, Bob, 7 kg to 8 men and 9 cats"), (4, "two words"), (5, "7 8 9"), (6, "word"), *((10 + n, " ".join(f"item{n}w{k}" for k in range(n))) for n in range(1, 14))]
    docs = [(100 * k + pad, "pad " * pad + text + " end" * 7, k) for k, text in items for pad in range(7)]
    one_changed = [(9000 + q, " ".join("changed" if i == q else x for i, x in enumerate(items[1][1].split())), 2) for q in range(8)]
    d = spark.createDataFrame([x[:2] for x in docs + one_changed], "doc_id long, text string")
    b = spark.createDataFrame(items, "item_id long, text string")
    found = {(r.doc_id, r.item_id) for r in decontaminate.leaks(d, b).collect()}
    assert found == {(i, k) for i, _, k in docs + one_changed if k != 5}
    assert leak_rows(d, b) == brute_leaks([x[:2] for x in docs + one_changed], items)


def test_leaks_with_slots_of_other_lengths_and_inserted_words(spark):
    item = "Every morning the baker, Anna, drives 1000 km along the old coast road to the northern harbour, sells 250 loaves and then asks Anna how much is left"
    other = item.replace("Anna", "Maria Lopez").replace("1000 km", "1 000 km per hour").replace("250", "3 125")
    words = item.split()
    docs = [(1, "intro " + other + " end"), (2, other.replace("asks Maria Lopez", "asks Karl"))]
    docs += [(100 + q, " ".join(["so", "it", *words[:q], "inserted", *words[q:]])) for q in range(len(words))]
    docs += [(200 + q, " ".join(["so", "it", *words[:q], "two", "more", *words[q:], "end"])) for q in range(len(words))]
    docs += [(300 + q, " ".join(words[:q] + words[q + 1 :])) for q in range(len(words))]
    docs += [(900, "the old coast road to the northern harbour is closed"), (901, "and then asks how much is left " * 9), (None, item), (5, None), (7, item), (7, "clean text of the same id, nothing else to be seen in it")]
    d = spark.createDataFrame(docs, "doc_id long, text string")
    b = spark.createDataFrame([(1, item)], "item_id long, text string")
    rows = decontaminate.leaks(d, b).collect()
    assert {(r.doc_id, r.item_id, r["at"]) for r in rows} == brute_leaks(docs, [(1, item)])
    assert {i for i, _ in docs if i not in (2, 900, 901, 5)} == {r.doc_id for r in rows}
    assert sum(r.doc_id == 7 for r in rows) == 1


def test_leaks_behind_long_runs(spark):
    item = "seven green lamps hang over doors of every old boat house in this harbour"
    runs = {1: "12 " * 20_000, 2: "and " + "Anna " * 20_000, 3: "12 34ab " * 5_000, 4: "1 " * 20_000 + "5km "}
    docs = [(k, x + item) for k, x in runs.items()]
    d = spark.createDataFrame(docs, "doc_id long, text string")
    rows = decontaminate.leaks(d, spark.createDataFrame([(1, item)], "item_id long, text string")).collect()
    assert {(r.doc_id, r["at"]) for r in rows} == {(1, 2), (2, 3), (3, 10_001), (4, 3)}


def test_kernel_against_enumeration():
    words = ["idiot", "idXiot", "moron", "zzz", "iiddiioott", "abcabcabc", "дурак", "дур-ак", "a", "😀b"]

    def feats(w):
        out, length, w = {}, 0, [toxicity.START, *map(ord, w), toxicity.STOP]
        for i in range(len(w)):
            for j in range(i + 1, len(w)):
                for k in range(j + 1, min(len(w), i + toxicity.SPAN)):
                    value = toxicity.DECAY ** (k - i + 1)
                    out[w[i], w[j], w[k]] = out.get((w[i], w[j], w[k]), 0) + value
                    length += value**2
        return {key: v / length**0.5 for key, v in out.items()}

    f = [feats(w) for w in words]
    keys = np.array(sorted(set().union(*f)))
    bins = toxicity.subsequence(*keys.T).tolist()
    assert len(set(bins)) == len(bins)
    want = [[sum(v * b.get(k, 0) for k, v in a.items()) for b in f] for a in f]
    kernel = toxicity.Kernel(words)
    assert np.allclose(kernel(words), want, atol=1e-5)
    weights = np.random.default_rng(2).normal(size=len(words))
    machine = toxicity.Machine(kernel, weights, 0.25)
    assert np.allclose(machine.margins(words), np.array(want) @ weights + 0.25, atol=1e-4)
    assert np.allclose(pickle.loads(pickle.dumps(machine)).margins(words), machine.margins(words))
    long = "x" * 40 + "idiot" + "y" * 40
    assert machine.margins([long])[0] == max(machine.margins([long[i : i + toxicity.PIECE] for i in range(0, len(long) - toxicity.PIECE + toxicity.STEP, toxicity.STEP)]))


def test_kernel_of_many_landmarks_in_little_memory():
    """The products of subsequences and landmarks come some words at a time: of 256 words at once they took hundreds of MB."""
    rng = random.Random(5)
    words = list(dict.fromkeys("".join(rng.choice("abcdef") for _ in range(rng.randint(8, 20))) for _ in range(1_536)))
    kernel = toxicity.Kernel(words)
    tracemalloc.start()
    got = kernel(words)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < got.nbytes + 100e6
    for i in (0, 700, len(words) - 1):  # one word at a time
        assert np.allclose(got[i], kernel([words[i]])[0], rtol=1e-5, atol=1e-6)


def test_words_of_the_sample_clear_the_caches_of_other_operators(monkeypatch):
    """Workers live on from the tokens of one run to the words of the next one, and kept both."""
    cleared = []
    monkeypatch.setattr(common, "_CACHES", {})
    common.only_cache("tokens", lambda: cleared.append("tokens"))
    batch = pa.RecordBatch.from_arrays([pa.array([1, 2]), pa.array(["one two two", None]), pa.array([0, 1], pa.int32())], ["h", "text", "y"])
    assert [r for b in toxicity._worded([batch]) for r in b.to_pylist()] == [{"h": 1, "words": ["one", "two"], "y": 0}, {"h": 2, "words": [], "y": 1}]
    assert cleared == ["tokens"]


def test_machine_learns_from_labels_of_texts_alone():
    """Gapped and inserted characters; some toxic texts without any insult; labels of words are never given."""
    rng = random.Random(3)
    plain = ["".join(rng.choice("abcdefghijklmnop") for _ in range(rng.randint(3, 9))) for _ in range(500)]
    texts, labels = [], []
    for i in range(800):
        w, toxic = rng.sample(plain, 20), int(i % 5 == 0)
        if toxic and i % 45:
            w.append(rng.choice(["scoundrel", "numskull"]))
        texts.append(w)
        labels.append(toxic)
    model = toxicity.fit(texts, labels)
    found = lambda w: float(model.describe([" ".join((*plain[:10], w))])[0, 0])
    assert all(found(w) > 0.2 for w in ("scoundrel", "scoundxrel", "sco-und-rel", "s c o u n d r e l", "numskulls", "numsk*ll", "nuumskull"))
    assert all(found(w) < -0.5 for w in ("", "scent", "number", "skilled"))
    assert model.score([" ".join((*plain[:10], "scoundrel"))])[0] > 0.9 > 0.1 > model.score([" ".join(plain[:10])])[0]
    assert toxicity.fit([["a"]], [1]).machine is None


def test_toxicity_on_held_out_rows(spark, edge_docs):
    rng = random.Random(9)
    vocab = ["".join(rng.choice(["the", "an", "er", "ing", "ho", "re", "lo"]) for _ in range(rng.randint(1, 4))) for _ in range(300)]
    bad = ["scoundrel", "numskull", "dimwit"]
    rows = []
    for i in range(900):
        w = [rng.choice(vocab) for _ in range(rng.randint(10, 80))]
        toxic = int(rng.random() < 0.2)
        for _ in range(toxic * rng.randint(1, 3)):
            x = rng.choice(bad)
            if zlib.crc32(str(i).encode()) % 5 == 0 and rng.random() < 0.5:
                k = rng.randrange(2, len(x))
                x = x[:k] + rng.choice("-.x*") + x[k:]
            w[rng.randrange(len(w))] = x
        rows.append((i, " ".join(w), toxic))
    docs = spark.createDataFrame([(i, t, "en", "s") for i, t, _ in rows], "doc_id long, text string, lang string, toxic string")
    labels = spark.createDataFrame([(i, 1, y) for i, _, y in rows] + [(None, 1, 1), (7_000, 1, None)], "doc_id long, quality int, toxic int")
    model = toxicity.train_on(docs, labels)
    got = {r.doc_id: r.s for r in docs.select("doc_id", toxicity.toxicity(model, "text", spark).alias("s")).collect()}
    test = [(i, y) for i, _, y in rows if zlib.crc32(str(i).encode()) % 5 == 0]
    assert sum((got[i] >= 0.5) == bool(y) for i, y in test) / len(test) > 0.97
    assert all(r.s < 0.5 for r in edge_docs.select(toxicity.toxicity(model, "text", spark).alias("s")).collect())
    odd = docs.unionByName(docs.withColumn("text", F.lit(None).cast("string")).limit(40)).unionByName(docs.withColumn("text", F.lit("")).limit(40))
    again = toxicity.train_on(odd, labels)
    assert sum(r.s >= 0.5 for r in docs.select(toxicity.toxicity(again, "text", spark).alias("s")).collect()) > 50
    empty = toxicity.train_on(docs.withColumn("text", F.lit("")), labels)
    assert {r.s for r in docs.select(toxicity.toxicity(empty, "text", spark).alias("s")).collect()} == {0.0}
    none = toxicity.train_on(docs, labels.where("toxic = 0"))
    assert {r.s for r in docs.select(toxicity.toxicity(none, "text", spark).alias("s")).collect()} == {0.0}


def test_pipeline_stages(spark, data, tmp_path):
    import corpus_pipeline as p

    docs = spark.read.parquet(f"{data}/documents.parquet")
    for k, (name, stage) in enumerate(p.STAGES):
        before = {r.doc_id: r.text for r in docs.collect()}
        out = stage(spark, docs, data)
        out.write.parquet(f"{tmp_path}/{k}")
        docs = spark.read.parquet(f"{tmp_path}/{k}")
        kept = {r.doc_id for r in docs.collect()}
        if name == "near_duplicates":
            root = {i: r for i, _, r, _ in brute_near(sorted(before.items()), 80)}
            assert kept == {i for i, r in root.items() if i == r}
        elif name == "decontamination":
            bench = [(r.item_id, r.text) for r in spark.read.parquet(f"{data}/benchmark.parquet").collect()]
            assert set(before) - kept == {d for d, _, _ in brute_leaks(before.items(), bench)}
        elif name != "toxicity":
            assert kept == set(before)
        if k < len(p.STAGES) - 1:
            assert docs.columns == list(p.COLUMNS)
    assert "ids_sha256" in docs.columns and p.run(spark, data).count() == docs.count()


def test_pipeline_edges(spark, data, edge_docs):
    import corpus_pipeline as p

    for docs in (edge_docs, edge_docs.limit(0)):
        for _, stage in p.STAGES:
            docs = stage(spark, docs, data)
        docs.collect()
