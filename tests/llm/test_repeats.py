import collections
import hashlib
import random
import re

import numpy as np
from pyspark.sql import functions as F
from umine.llm import bwt, repeats

WORD = re.compile(rb"[^\x20\x09-\x0D]+")


def _low(i):
    return -(1 << 63) if i is None else i


def brute_bytes(rows, least):
    first = {}
    for i, t in rows:
        b = (t or "").encode()
        for k in range(len(b) - least + 1):
            w = b[k : k + least]
            first[w] = min(first.get(w, _low(i)), _low(i))
    out = []
    for i, t in rows:
        b = (t or "").encode()
        gone = np.zeros(len(b), bool)
        for k in range(len(b) - least + 1):
            if first[b[k : k + least]] < _low(i):
                gone[k : k + least] = True
        kept = bytes(x for x, g in zip(b, gone) if not g)
        spans = int((gone & ~np.concatenate(([False], gone[:-1]))).sum()) if len(b) else 0
        out.append((i, len(b), int(gone.sum()), spans, hashlib.sha256(kept).hexdigest()))
    return out


def brute_words(rows, window, text_hash):
    """Rows of one id follow each other by the hash of their texts; equal rows are one."""
    counts = collections.Counter(rows)
    seen, out = set(), []
    for i, t in sorted(counts, key=lambda x: (_low(x[0]), text_hash[x[1]])):
        w = WORD.findall((t or "").encode())
        gone = [False] * len(w)
        for k in range(len(w) - window + 1):
            key = tuple(w[k : k + window])
            if key in seen:
                gone[k : k + window] = [True] * window
            seen.add(key)
        kept = b" ".join(x for x, g in zip(w, gone) if not g)
        out += [(i, len(w), sum(gone), hashlib.sha256(kept).hexdigest())] * counts[i, t]
    return out


def key(r):
    return tuple((x is not None, x) for x in r)


def test_interval_expansion_finds_equal_prefixes():
    rng = random.Random(5)
    for _ in range(60):
        d = bytes(rng.choice(b"ab\0") for _ in range(rng.randint(1, 200)))
        d = d + d[: len(d) // 2]
        least = rng.randint(1, 12)
        groups = {}
        for start, group in zip(*bwt.classes(np.frombuffer(d, np.uint8), least)):
            if start + least <= len(d):
                groups.setdefault(d[start : start + least], set()).add(int(group))
        assert all(len(g) == 1 for g in groups.values())
        assert len({min(g) for g in groups.values()}) == len(groups)


def _variants(spark):
    """Near copies with edits at all distances, shifted starts and repeats within a document."""
    rng = random.Random(11)
    vocab = ["".join(rng.choice("abcdeé") for _ in range(rng.randint(1, 7))) for _ in range(60)]
    rows = []
    for d in range(40):
        base = [rng.choice(vocab) for _ in range(rng.randint(5, 120))] if d < 12 else list(rng.choice(rows)[2])
        for _ in range(rng.randint(0, 4)):
            base[rng.randrange(len(base))] = rng.choice(vocab)
        if rng.random() < 0.4:
            base = base[rng.randrange(len(base)) :] + base[: rng.randint(0, 60)]
        rows.append((rng.randint(0, 60), None, base))
    rows = {i: (i, " ".join(b)) for i, _, b in rows if b}
    return list(rows.values())


def test_bytes_against_brute_force(spark, edge_docs, data):
    given = [(r.doc_id, r.text) for r in spark.read.parquet(f"{data}/documents.parquet").select("doc_id", "text").limit(120).collect()]
    for rows in ([(r.doc_id, r.text) for r in edge_docs.collect()], _variants(spark), given, []):
        df = spark.createDataFrame([(i, t, 1) for i, t in rows], "doc_id long, text string, chunk int")
        got = [tuple(r) for r in repeats.remove_repeated_bytes(df).collect()]
        assert sorted(got, key=key) == sorted(brute_bytes(rows, 50), key=key)


def test_words_against_brute_force(spark, edge_docs, data):
    given = [(r.doc_id, r.text) for r in spark.read.parquet(f"{data}/documents.parquet").select("doc_id", "text").collect()]
    for rows in ([(r.doc_id, r.text) for r in edge_docs.collect()], _variants(spark), given, []):
        df = spark.createDataFrame([(i, t, 1) for i, t in rows], "doc_id long, text string, bucket int")
        got = [(r.doc_id, r.n_units, r.n_removed, r.kept_sha256) for r in repeats.remove_repeated_words(df).collect()]
        text_hash = {r.text: r.h for r in df.select("text", F.xxhash64("text").alias("h")).collect()}
        assert sorted(got, key=key) == sorted(brute_words(rows, 20, text_hash), key=key)


def test_bytes_around_an_anchor_with_many_neighbourhoods(spark):
    """One line in every document: its strings are dealt to blocks, and windows are settled across them."""
    rng = random.Random(4)
    rows = []
    for i in range(300):
        left, right = ("".join(rng.choice("abcdefgh") for _ in range(rng.randint(0, 40))) for _ in range(2))
        if i % 7 == 0 and rows:
            left = rows[rng.randrange(len(rows))][1][:30]
        rows.append((rng.randrange(10**6), f"{left}The same line stands in each of these documents{right}"))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    want = sorted(brute_bytes(rows, 50), key=key)
    for n in (1_024, 16, 2):
        assert sorted(map(tuple, repeats.remove_repeated_bytes(df, block_strings=n).collect()), key=key) == want


def test_two_hashes_tell_equal_first_hashes_apart():
    first, second = np.array([5, 7, 5, 5, 7], np.uint64), np.array([2, 1, 1, 2, 1], np.uint64)
    order = repeats._order(first, second)
    assert order.tolist() == [2, 0, 3, 1, 4] and repeats._heads(first[order], second[order]).tolist() == [0, 1, 3]
    assert repeats._among_pairs(first, second, np.array([5], np.uint64), np.array([2], np.uint64)).tolist() == [True, False, False, True, False]
