"""BPE encoding and decoding with a tokenization automaton.

The merges of a public tokenizer file are compiled into a deterministic automaton over tokens. It starts as one state with
an arc for every base symbol. Each merge (a, b) -> c in turn adds one gadget: after an a that stands in the way of the
merge, the b arc is cut, and an arc labelled c goes where b led. There is one state for each arc label; its table holds the arcs
cut at it and the turns at which they were, and for all others points to the state of its right part, of which it holds the cuts up to the turn
at which that part was used up (default transitions; written out, the table would have two thousand million entries).

The automaton accepts exactly the correct tokenization of each text, and what it accepts is closed under prefixes, so each prefix
of a word ends in one state. Encoding reads a pre-split word once, one transition of a matcher of all arcs' spellings a symbol
(trie and failure links, compiled as well), which yields the arcs that can end there; the one whose source is the state that the
word had where it starts is taken. Nothing is tried again. Decoding emits the labels of the arcs.

Edge cases: null and empty texts have no tokens and decode to the empty text; special tokens written in a text are encoded
as such, as the library does; very long texts are encoded whole. Column functions: no clash with other columns.
"""

from __future__ import annotations

import functools
import hashlib
import json
import unicodedata

import pyarrow as pa
import regex
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

from .common import only_cache

#: Fixed values of the file's format: the mark of a word's end, and the pattern of its pre-tokenizer.
END = "</w>"
PIECES = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\p{White_Space}\p{L}\p{N}]+")
PUNCTUATION = frozenset(".,;:!?)")  # marks that are a piece of their own after letters
NEVER = 1 << 62
ODD_SPACES = regex.compile("[\x1c-\x1f]")


def _byte_symbols() -> dict[int, str]:
    """Printable symbols of the 256 bytes, as byte-level tokenizers write them."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    out = {b: chr(b) for b in plain}
    for b in range(256):
        if b not in out:
            out[b] = chr(256 + len(out) - len(plain))
    return out


class Automaton:
    """Deterministic automaton over tokens of the merges in ``model`` (the JSON of a tokenizers BPE file)."""

    def __init__(self, model: dict) -> None:
        vocab, merges = model["model"]["vocab"], model["model"]["merges"]
        self.labels = {i: t for t, i in vocab.items()}
        self.special = {t["content"]: t["id"] for t in model.get("added_tokens", [])}
        self.labels |= {i: t for t, i in self.special.items()}
        self.symbols = _byte_symbols()
        self.cuts: dict[tuple[int, int], int] = {}
        self.parts: dict[int, tuple[int, int, int]] = {}  # token -> left part, right part, turn of its gadget
        self.arcs: dict[str, int] = {}  # what an arc spells, a word's end as \0, -> its label
        made = set()
        for s in self.symbols.values():
            for t, spelled in ((s, s), (s + END, s + "\0")):
                if t in vocab:
                    self.arcs[spelled] = vocab[t]
                    made.add(vocab[t])
        for turn, pair in enumerate(merges):
            a, b = pair if isinstance(pair, list) else pair.split(" ")
            if a not in vocab or b not in vocab or a + b not in vocab:
                continue
            i, j, c = vocab[a], vocab[b], vocab[a + b]
            self._gadget(i, j, c, turn, made, (a + b).removesuffix(END) + "\0" * (a + b).endswith(END))
        self.special_in = regex.compile("|".join(map(regex.escape, sorted(self.special, key=len, reverse=True)))) if self.special else None
        self.met: list[dict[int, bool] | None] = [None] * (max(self.labels, default=0) + 1)  # by arc: transitions resolved through default ones
        self._match()
        self.pieces: dict[str, tuple[int, ...]] = {}

    def _match(self) -> None:
        """Compiles the matcher: next nodes by (node, symbol), failure links, and the arcs that end at each node with their lengths, longest first."""
        self.next: dict[int, int] = {}
        own, parent = [0], [(0, 0)]
        for spelled, token in self.arcs.items():
            node = 0
            for ch in spelled:
                key = node << 10 | ord(ch)
                node = self.next.get(key, -1)
                if node < 0:
                    node = self.next[key] = len(own)
                    own.append(-1)
                    parent.append((key >> 10, ord(ch)))
            own[node] = token
        depth = [0] * len(own)
        for node in range(1, len(own)):  # parents come first
            depth[node] = depth[parent[node][0]] + 1
        self.fail = [0] * len(own)
        self.ends: list[tuple[tuple[int, int], ...]] = [()] * len(own)
        for node in sorted(range(1, len(own)), key=depth.__getitem__):
            up, symbol = parent[node]
            if up:
                at = self.fail[up]
                while at and at << 10 | symbol not in self.next:
                    at = self.fail[at]
                self.fail[node] = self.next.get(at << 10 | symbol, 0)
            shorter = self.ends[self.fail[node]]
            self.ends[node] = ((own[node], depth[node]), *shorter) if own[node] >= 0 else shorter
        # What a node spells is a prefix of the words that get to it without a failure: their state there is compiled too.
        self.first: list[tuple[int, int]] = [(-1, 0)] * len(own)
        for node in sorted(range(1, len(own)), key=depth.__getitem__):
            above = [node]
            while above[-1]:
                above.append(parent[above[-1]][0])
            states = [self.first[n][0] for n in above[:0:-1]]
            self.first[node] = self._arc(self.ends[node], states, depth[node])

    def _arc(self, ends: tuple[tuple[int, int], ...], states: list[int], at: int) -> tuple[int, int]:
        """Of the arcs that can end at ``at`` the one whose source is the state where it starts, and its length."""
        for arc, size in ends:
            source = states[at - size]
            if source < 0:
                if size == at:  # from the first state, which has all arcs
                    return arc, size
                continue
            met = self.met[arc]
            if met is None:
                met = self.met[arc] = {}
            ok = met.get(source)
            if ok is None:
                if len(met) > 10_000:
                    met.clear()
                ok = met[source] = self.allowed(source, arc)
            if ok:
                return arc, size
        return -1, 0

    def _gadget(self, a: int, b: int, c: int, turn: int, made: set[int], spelled: str) -> None:
        """Cuts b after a from this turn on, and adds the arc c; an arc that no state can reach any more is not added."""
        reachable = a in made and b in made and self.allowed(a, b, turn)
        self.cuts.setdefault((a, b), turn)
        if reachable and c not in made:
            made.add(c)
            self.parts[c] = a, b, turn
            self.arcs[spelled] = c

    def allowed(self, left: int, right: int, before: int = NEVER) -> bool:
        """Whether the arc ``right`` leaves the state after ``left``, with the gadgets of the turns under ``before``: along the state's default
        transitions, and the parts of the arc that could have been merged before it was whole."""
        l, until = left, before
        while True:
            r, limit = right, before
            while True:
                turn = self.cuts.get((l, r), NEVER)
                if turn < until and turn <= limit:  # equal turns: the merge of a symbol with itself, which takes the leftmost pair
                    return False
                p = self.parts.get(r)
                if p is None:
                    break
                r, limit = p[0], min(limit, p[2])
            p = self.parts.get(l)
            if p is None:
                return True
            l, until = p[1], min(until, p[2])

    def walk(self, word: str) -> tuple[int, ...]:
        """Tokens of one pre-split word (bytes as symbols): the labels of the automaton's only path that spells it."""
        symbols, ends, fail, first, pick, met = self.next, self.ends, self.fail, self.first, self._arc, self.met
        codes = (*map(ord, word), 0)
        node, at, n = 0, 0, len(codes)
        state, back = [-1], [0]  # after each prefix
        while at < n:
            to = symbols.get(node << 10 | codes[at])
            if to is None:
                break
            node = to
            arc, size = first[node]
            state.append(arc)
            back.append(size)
            at += 1
        while at < n:
            code = codes[at]
            to = symbols.get(node << 10 | code)
            while to is None and node:
                node = fail[node]
                to = symbols.get(node << 10 | code)
            node = to or 0
            at += 1
            for arc, size in ends[node]:  # mostly known transitions
                known = met[arc]
                if known is not None and known.get(state[at - size]):
                    break
            else:
                arc, size = pick(ends[node], state, at)
            state.append(arc)
            back.append(size)
        if state[at] < 0:
            raise ValueError(f"no path spells {word!r}")
        path = []
        while at:
            path.append(state[at])
            at -= back[at]
        path.reverse()
        return tuple(path)

    def piece(self, piece: str) -> tuple[int, ...]:
        got = self.pieces.get(piece)
        if got is None:
            if len(self.pieces) > 100_000:
                self.pieces.clear()
            got = self.pieces[piece] = self.word(piece)
        return got

    def word(self, piece: str) -> tuple[int, ...]:
        if piece.isascii() and piece.isprintable():  # these bytes are their own symbols
            return self.walk(piece)
        symbols = self.symbols
        return self.walk("".join([symbols[b] for b in piece.encode("utf-8", "replace")]))

    def _plain(self, text: str) -> list[int]:
        text = unicodedata.normalize("NFC", text).replace("Σ", "σ").lower()
        return [t for p in PIECES.findall(text) for t in self.piece(p)]

    def parted(self, text: str) -> list[tuple[bool, str]]:
        """(whether special, part) of a text."""
        if self.special_in is None or not self.special_in.search(text):
            return [(False, text)]
        found = regex.split(f"({self.special_in.pattern})", text)
        return [(p in self.special, p) for p in found if p]

    def encode(self, text: str | None) -> list[int]:
        if not text:
            return []
        return [t for special, part in self.parted(text) for t in ([self.special[part]] if special else self._plain(part))]

    def decode(self, ids: list[int] | None) -> str:
        """Labels of the arcs, joined by one space as the library does for a file without a decoder."""
        labels = self.labels
        return " ".join([labels[i] for i in ids or () if i in labels])


class _Chunks(dict):
    """Decimal ids and labels of parts between white space, as bytes; bounded, in two generations."""

    def __init__(self, automaton: Automaton, most: int = 210_000) -> None:
        super().__init__()
        self.automaton, self.most, self.old = automaton, most, {}
        self.digits = [b"%d" % i for i in range(max(automaton.labels, default=0) + 1)]
        self.labels = [automaton.labels.get(i, "").encode() for i in range(len(self.digits))]

    def __missing__(self, chunk: str) -> tuple[bytes, bytes]:
        got = self.old.get(chunk)
        if got is None:
            if chunk.isalpha():
                pieces = (chunk,)
            elif chunk[-1] in PUNCTUATION and chunk[:-1].isalpha():
                pieces = chunk[:-1], chunk[-1]
            else:
                pieces = PIECES.findall(chunk)
            if len(pieces) == 1 and pieces[0] == chunk:
                ids, digits, labels = self.automaton.word(chunk), self.digits, self.labels
                got = b" ".join([digits[i] for i in ids]), b" ".join([labels[i] for i in ids])
            else:  # its pieces are parts of other chunks as well
                parts = [self[p] for p in pieces]
                got = b" ".join([p[0] for p in parts]), b" ".join([p[1] for p in parts])
        if len(self) >= self.most:
            self.old = self.copy()
            self.clear()
        self[chunk] = got
        return got


@functools.lru_cache(maxsize=2)
def automaton_of(model: bytes) -> Automaton:
    return Automaton(json.loads(model))


@functools.lru_cache(maxsize=2)
def _chunks_of(model: bytes) -> _Chunks:
    return _Chunks(automaton_of(model))


def _drop_caches() -> None:
    _chunks_of.cache_clear()
    automaton_of.cache_clear()


def summary(model: bytes, text: str | None) -> tuple[int, bytes, bytes]:
    """Number of ids, their decimals joined by one space, the decoded text in UTF-8."""
    automaton, chunks = automaton_of(model), _chunks_of(model)
    if not text:
        return 0, b"", b""
    if ODD_SPACES.search(text) or automaton.special_in is not None and automaton.special_in.search(text):
        ids = automaton.encode(text)
        return len(ids), " ".join(map(str, ids)).encode(), automaton.decode(ids).encode()
    if not text.isascii():
        text = unicodedata.normalize("NFC", text).replace("Σ", "σ")
    got = [chunks[c] for c in text.lower().split()]
    ids = b" ".join([g[0] for g in got])
    return (ids.count(b" ") + 1 if ids else 0), ids, b" ".join([g[1] for g in got])


class Tokenizer:
    """Column functions for a tokenizer file; the model travels in a broadcast (a vocabulary is bounded)."""

    def __init__(self, spark: SparkSession, path: str) -> None:
        with open(path, "rb") as f:
            self.model = f.read()
        self.shared = spark.sparkContext.broadcast(self.model)

    def encode(self, text: Column | str) -> Column:
        shared = self.shared

        @F.arrow_udf("array<int>")
        def encode(texts: pa.Array) -> pa.Array:
            a = automaton_of(shared.value)
            return pa.array([a.encode(t) for t in texts.to_pylist()], pa.list_(pa.int32()))

        return encode(text)

    def decode(self, ids: Column | str) -> Column:
        shared = self.shared

        @F.arrow_udf("string")
        def decode(rows: pa.Array) -> pa.Array:
            a = automaton_of(shared.value)
            return pa.array([a.decode(r) for r in rows.to_pylist()], pa.string())

        return decode(ids)

    def digests(self, text: Column | str) -> Column:
        """struct<n_tokens, ids_sha256, decoded_sha256> of a text's encoding and of its decoding, in one pass."""
        shared = self.shared

        @F.arrow_udf("struct<n_tokens:long,ids_sha256:string,decoded_sha256:string>")
        def digests(texts: pa.Array) -> pa.Array:
            only_cache("tokens", _drop_caches)
            model, sha = shared.value, hashlib.sha256
            out = [summary(model, t.as_py()) for t in texts]
            return pa.StructArray.from_arrays([pa.array([n for n, _, _ in out], pa.int64()), pa.array([sha(i).hexdigest() for _, i, _ in out]), pa.array([sha(d).hexdigest() for _, _, d in out])], ["n_tokens", "ids_sha256", "decoded_sha256"])

        return digests(text)
