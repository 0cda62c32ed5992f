"""Secret scan by trigram inverted indexes.

Every rule's regular expression is turned into a Boolean query over trigrams that each of its matches must hold.
Each batch of documents is an index segment: postings lists (document ordinals) of exactly the trigrams that some
query names, built from the bytes of all texts with ASCII letters folded. A query is answered by intersecting and
uniting postings; the rule's expression then verifies the candidates. A rule without mandatory trigrams reads
every document. Segments are independent, so nothing is shuffled and a lost task is simply run again.

Defined cases: null or empty text has no spans; rows with equal ids are scanned each for itself; spans are code
point offsets with exclusive ends, ordered by start and then by rule order; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterable
from dataclasses import dataclass
from re import _parser as sre

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from webcorpus.llm.common import over_texts

#: Sets of literal strings larger than this, and classes of more letters, are not enumerated.
MAX_STRINGS, MAX_CLASS = 64, 8


@dataclass(frozen=True)
class Rule:
    """``min_chars`` bounds the match (or ``group`` of it); shorter matches are dropped without a retry."""

    name: str
    pattern: str
    min_chars: int = 0
    group: int = 0


# The three base rules.
_ASSIGN_WORD = "(?:[pP][aA][sS][sS][wW][oO][rR][dD]|[pP][aA][sS][sS][wW][dD]|[sS][eE][cC][rR][eE][tT]|[tT][oO][kK][eE][nN]|[aA][pP][iI]_?[kK][eE][yY])"
BASE_RULES = (
    Rule("assign", _ASSIGN_WORD + r"""["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 6, 1),
    Rule("access", r"AKIA[A-Z0-9]+", 20),
    Rule("hex", r"(?<![0-9a-f])[0-9a-f]{24,}", 24),
)
# Public token formats.
MORE_RULES = (
    Rule("pem", r"-----BEGIN [A-Z ]{0,40}PRIVATE KEY-----"),
    Rule("jwt", r"eyJ[A-Za-z0-9_-]{8,}\.eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}"),
    Rule("github", r"gh[pousr]_[A-Za-z0-9]{36,}"),
    Rule("slack", r"xox[abprs]-[A-Za-z0-9-]{10,}"),
    Rule("google", r"AIza[0-9A-Za-z_-]{35}"),
    Rule("stripe", r"[sr]k_(?:live|test)_[0-9a-zA-Z]{16,}"),
    Rule("url_login", r"[a-z][a-z0-9+.-]{1,20}://[^\s:/@]{1,64}:[^\s:/@]{1,64}@"),
)
RULES = BASE_RULES + MORE_RULES

# ---------------------------------------------------------------- trigram queries


def _fold(text: str) -> bytes:
    return text.encode().lower()


def _all(parts: Iterable) -> object:
    parts = [p for p in parts if p is not True]
    return True if not parts else parts[0] if len(parts) == 1 else ("and", tuple(dict.fromkeys(parts)))


def _any(parts: Iterable) -> object:
    parts = list(dict.fromkeys(parts))
    return True if True in parts or not parts else parts[0] if len(parts) == 1 else ("or", tuple(parts))


def _needs(strings: set[bytes]) -> object:
    """What a document must hold if it holds one of these strings."""
    sets = {frozenset(s[i : i + 3] for i in range(len(s) - 2)) for s in strings}
    least = [x for x in sets if not any(y < x for y in sets)]  # a set that holds another one adds nothing
    return _any(_all(("tri", t) for t in sorted(x)) for x in sorted(least, key=sorted))


def _class_letters(items) -> set[bytes] | None:
    out: set[bytes] = set()
    for op, arg in items:
        if op is sre.LITERAL:
            out.add(_fold(chr(arg)))
        elif op is sre.RANGE and arg[1] - arg[0] < 3 * MAX_CLASS:
            out |= {_fold(chr(c)) for c in range(arg[0], arg[1] + 1)}
        else:
            return None
    return out if len(out) <= MAX_CLASS else None


def _walk(seq) -> tuple[set[bytes] | None, object]:
    """The finite set of folded strings a parsed sequence can match (or None), and a query that any match fulfils."""
    run, query, finite = {b""}, True, True
    for op, arg in seq:
        strings, more = None, True
        if op is sre.LITERAL:
            strings = {_fold(chr(arg))}
        elif op is sre.IN:
            strings = _class_letters(arg)
        elif op is sre.SUBPATTERN:
            strings, more = _walk(arg[-1])
        elif op is sre.BRANCH:
            branches = [_walk(b) for b in arg[1]]
            if all(s is not None for s, _ in branches):
                strings = set().union(*(s for s, _ in branches))
            else:
                more = _any(_needs(s) if s is not None else q for s, q in branches)
        elif op in (sre.MAX_REPEAT, sre.MIN_REPEAT, sre.POSSESSIVE_REPEAT):
            low, high, sub = arg
            inner, inner_query = _walk(sub)
            if (low, high) in ((0, 1), (1, 1)) and inner is not None:
                strings = inner | ({b""} if low == 0 else set())
            elif low >= 1:
                more = inner_query if inner is None else _needs(inner)
        elif op in (sre.AT, sre.ASSERT, sre.ASSERT_NOT):
            continue  # no width
        if strings is not None and len(strings) * len(run) <= MAX_STRINGS:
            run = {a + b for a in run for b in strings}
            continue
        query, finite = _all([query, _needs(run), more if strings is None else _needs(strings)]), False
        run = {b""}
    return (run, True) if finite else (None, _all([query, _needs(run)]))


def trigram_query(pattern: str) -> object:
    """Boolean query (True, ("tri", bytes), ("and", ...), ("or", ...)) that holds wherever ``pattern`` can match."""
    strings, query = _walk(sre.parse(pattern))
    return _needs(strings) if strings is not None else query


def query_trigrams(query: object) -> set[bytes]:
    if query is True:
        return set()
    kind, arg = query
    return {arg} if kind == "tri" else set().union(*(query_trigrams(q) for q in arg))


# ---------------------------------------------------------------- segments


class Segment:
    """Postings of the chosen trigrams over one batch of texts."""

    def __init__(self, texts: list[str], trigrams: list[bytes]):
        self.n = len(texts)
        raw = [t.encode("utf-8", "surrogatepass") for t in texts]
        ends = np.cumsum(np.fromiter((len(r) + 2 for r in raw), np.int64, self.n))
        data = np.frombuffer(b"\0\0".join(raw).lower() + b"\0\0", np.uint8).astype(np.uint32)
        self.lists: dict[bytes, np.ndarray] = dict.fromkeys(trigrams, np.zeros(0, np.int64))
        if not trigrams or len(data) < 3:
            return
        codes = (data[:-2] << 16) | (data[1:-1] << 8) | data[2:]
        wanted = np.zeros(1 << 24, bool) if Segment._wanted is None else Segment._wanted
        Segment._wanted = wanted
        keys = np.array([int.from_bytes(t, "big") for t in trigrams], np.uint32)
        wanted[keys] = True
        at = np.flatnonzero(wanted[codes])
        wanted[keys] = False
        docs = np.searchsorted(ends, at, side="right")
        pairs = np.unique((codes[at].astype(np.int64) << 32) | docs)
        found = pairs >> 32
        for t, key in zip(trigrams, keys):
            a, b = np.searchsorted(found, [int(key), int(key) + 1])
            self.lists[t] = pairs[a:b] & 0xFFFFFFFF

    _wanted: np.ndarray | None = None

    def candidates(self, query: object) -> np.ndarray:
        if query is True:
            return np.arange(self.n)
        kind, arg = query
        if kind == "tri":
            return self.lists[arg]
        parts = sorted((self.candidates(q) for q in arg), key=len)
        out = parts[0]
        for p in parts[1:]:
            out = np.intersect1d(out, p, assume_unique=True) if kind == "and" else np.union1d(out, p)
        return out


class Scanner:
    """Compiled rules with their trigram queries."""

    def __init__(self, rules: tuple[Rule, ...] = RULES):
        self.rules = rules
        self.compiled = [re.compile(r.pattern) for r in rules]
        self.queries = [trigram_query(r.pattern) for r in rules]
        self.trigrams = sorted(set().union(*(query_trigrams(q) for q in self.queries)))

    def verify(self, k: int, text: str) -> list[tuple[int, int]]:
        rule = self.rules[k]
        return [m.span() for m in self.compiled[k].finditer(text) if m.end(rule.group) - m.start(rule.group) >= rule.min_chars]

    def scan(self, texts: list[str]) -> list[list[tuple[int, int, int]]]:
        """Per text (start, rule index, end), ordered."""
        found: list[list[tuple[int, int, int]]] = [[] for _ in texts]
        segment = Segment(texts, self.trigrams)
        for k, query in enumerate(self.queries):
            for i in segment.candidates(query).tolist():
                found[i] += [(a, k, b) for a, b in self.verify(k, texts[i])]
        for spans in found:
            spans.sort()
        return found


_scanners: dict[tuple, Scanner] = {}


def scanner(rules: tuple[Rule, ...]) -> Scanner:
    return _scanners.setdefault(rules, _scanners.get(rules) or Scanner(rules))


def scan_secrets(df: DataFrame, text_col: str = "text", id_col: str = "doc_id", rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """Rows (id, spans array<struct<kind,start,end>>), one per input row."""

    def run(texts, part):
        found = scanner(rules).scan(texts)
        spans = [[{"kind": rules[k].name, "start": a, "end": b} for a, k, b in x] for x in found]
        kind = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())]))
        return [part.column(0), pa.array(spans, kind)]

    id_type = df.schema[id_col].dataType.simpleString()
    return over_texts(df, text_col, [id_col], f"{id_col} {id_type}, spans array<struct<kind:string,start:bigint,`end`:bigint>>", run)


def secret_digest(df: DataFrame, text_col: str = "text", id_col: str = "doc_id", rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """Per row: counts of the base kinds, SHA-256 of the base spans, and all spans as text."""
    base = len(BASE_RULES)

    def run(texts, part):
        found = scanner(rules).scan(texts)
        written = [[(k, f"{rules[k].name}:{a}:{b}") for a, k, b in x] for x in found]
        counts = [pa.array([sum(k == i for k, _ in w) for w in written], pa.int64()) for i in range(base)]
        digest = [hashlib.sha256(",".join(s for k, s in w if k < base).encode()).hexdigest() for w in written]
        return [part.column(0), *counts, pa.array(digest, pa.string()), pa.array([",".join(s for _, s in w) for w in written], pa.string())]

    id_type = df.schema[id_col].dataType.simpleString()
    names = ", ".join(f"n_{r.name} bigint" for r in rules[:base])
    return over_texts(df, text_col, [id_col], f"{id_col} {id_type}, {names}, base_sha256 string, spans string", run)
