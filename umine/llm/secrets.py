"""Secret scans with multipart credential linking.

Three kinds of spans are reported whenever they are found (``assign``, ``access``, ``hex``). Weak parts - other key
identifiers, bare secret-like strings, endpoints - are common in clean texts, so each has a scope, an interval around it,
and is reported only if complementary parts lie in that scope: an interval join of identifiers, secrets and endpoints of
one text. Positions are code points, ends exclusive.

Edge cases: a null or empty text has no spans; very long texts are scanned whole; overlapping spans of different kinds are
all kept; an empty table gives no rows. The functions are column expressions, so other columns of the table never clash.
"""

from __future__ import annotations

import re
from bisect import bisect_left, bisect_right

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column
from pyspark.sql import functions as F

#: Names of assigned secrets, the kinds in order of report, and the least lengths of a match.
NAMES = ("password", "passwd", "secret", "token", "api_?key")
KINDS = ("assign", "access", "hex", "key_id", "bare_secret", "endpoint")
ASSIGN_LEAST, ACCESS_LEAST, HEX_LEAST = 6, 20, 24
#: Roles of the kinds in a credential.
ROLES = {"assign": "secret", "access": "identifier", "hex": "secret", "key_id": "identifier", "bare_secret": "secret", "endpoint": "endpoint"}
#: A weak part is reported if parts of all these roles lie in its scope.
NEEDS = {"key_id": ("secret",), "bare_secret": ("identifier",), "endpoint": ("identifier", "secret")}
SCOPE = 240


def _any_case(name: str) -> str:
    return "".join(f"[{c.lower()}{c.upper()}]" if c.isalpha() else c for c in name)


_NAMES = "|".join(map(_any_case, NAMES))
ASSIGN = re.compile(rf"({_NAMES})[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)")
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(rf"[0-9a-f]{{{HEX_LEAST},}}")  # maximal runs: the same spans as runs of any length, less the short ones
KEY_ID = re.compile(r"\b(?:ASIA|AROA|AIDA|ABIA)[A-Z0-9]{12,}\b|\b(?:client|account|tenant|key)_?id[\"']?\x20*[:=]\x20*[\"']?[A-Za-z0-9_.-]{6,}", re.ASCII)
BARE = re.compile(r"(?<![A-Za-z0-9+/=_-])[A-Za-z0-9+/]{40}(?![A-Za-z0-9+/=_-])")
ENDPOINT = re.compile(r"\b(?:https?|s3|jdbc:[a-z]+|postgres|mongodb|redis)://[^\s\"'<>]+", re.ASCII)
#: What a text must hold to have any span; weak parts alone need a complement that this finds as well.
SOME = rf"(?:{_NAMES})|AKIA|[0-9a-f]{{{HEX_LEAST}}}|ASIA|AROA|AIDA|ABIA|_?id[\"']?\x20*[:=]"


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(kind index, start, end) of the kinds that need no complement."""
    out = [(0, m.start(), m.end()) for m in ASSIGN.finditer(text) if m.end(2) - m.start(2) >= ASSIGN_LEAST]
    out += [(1, m.start(), m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= ACCESS_LEAST]
    return out + [(2, m.start(), m.end()) for m in HEX.finditer(text)]


def weak_spans(text: str) -> list[tuple[int, int, int]]:
    out = [(3, m.start(), m.end()) for m in KEY_ID.finditer(text)]
    for m in BARE.finditer(text):
        s = m.group()
        if re.search("[a-z]", s) and re.search("[A-Z]", s) and re.search("[0-9]", s):
            out.append((4, m.start(), m.end()))
    return out + [(5, m.start(), m.end()) for m in ENDPOINT.finditer(text)]


def link(base: list[tuple[int, int, int]], weak: list[tuple[int, int, int]], scope: int = SCOPE) -> list[tuple[int, int, int]]:
    """``base`` and the weak spans whose scopes hold all complementary roles, by start, then kind.

    The join runs over each role's spans sorted by start with running maxima of their ends, so it is a logarithm for each weak span.
    """
    by_role: dict[str, tuple[list[int], list[int]]] = {}
    for role in ("identifier", "secret", "endpoint"):
        own = sorted((s, e) for k, s, e in [*base, *weak] if ROLES[KINDS[k]] == role)
        ends, most = [], -1
        for _, e in own:
            ends.append(most := max(most, e))
        by_role[role] = [s for s, _ in own], ends

    def near(role: str, start: int, end: int) -> bool:
        starts, ends = by_role[role]
        first = bisect_left(ends, start - scope + 1)
        return first < bisect_right(starts, end + scope - 1)

    kept = [(k, s, e) for k, s, e in weak if all(near(role, s, e) for role in NEEDS[KINDS[k]])]
    return sorted({*base, *kept}, key=lambda x: (x[1], x[0], x[2]))


def spans_of(text: str | None, scope: int = SCOPE) -> list[tuple[int, int, int]]:
    if not text:
        return []
    base, weak = base_spans(text), weak_spans(text)
    return link(base, weak, scope) if base or len(weak) > 1 else []


_TYPE = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int32()), ("end", pa.int32())]))


def secret_spans(text: Column | str, scope: int = SCOPE) -> Column:
    """Spans of a text column as array<struct<kind, start, end>>, sorted by start, then by kind as listed."""

    @F.arrow_udf("array<struct<kind:string,start:int,end:int>>")
    def spans(texts: pa.Array) -> pa.Array:
        hit = pc.fill_null(pc.match_substring_regex(texts, SOME), False).to_pylist()
        return pa.array([[{"kind": KINDS[k], "start": s, "end": e} for k, s, e in spans_of(texts[i].as_py(), scope)] if h else [] for i, h in enumerate(hit)], _TYPE)

    return spans(text)


def redact(text: str, spans: list[tuple[int, int]], mark: str = "[secret]") -> str:
    """``text`` with each run of overlapping spans replaced by ``mark``."""
    out, at = [], 0
    for s, e in sorted(spans):
        if s >= at:
            out += [text[at:s], mark]
        elif e <= at:
            continue
        at = max(at, e)
    return "".join([*out, text[at:]])


def redacted(text: Column | str, scope: int = SCOPE, mark: str = "[secret]") -> Column:
    """A text column without its secrets (null stays null)."""

    @F.arrow_udf("string")
    def clean(texts: pa.Array) -> pa.Array:
        hit = pc.fill_null(pc.match_substring_regex(texts, SOME), False).to_pylist()
        if not any(hit):
            return texts
        return pa.array([redact(t, [(s, e) for k, s, e in spans_of(t, scope) if KINDS[k] != "endpoint"], mark) if h else t for t, h in ((x.as_py(), h) for x, h in zip(texts, hit, strict=True))], pa.string())

    return clean(text)


def digest(spans: Column, kinds: tuple[str, ...] | None = None) -> Column:
    """kind:start:end of the spans, comma-joined."""
    if kinds is not None:
        spans = F.filter(spans, lambda s: s["kind"].isin(*kinds))
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")
