"""Secrets by rules behind a trigram inverted index.

Each rule's pattern is parsed into a Boolean query over trigrams that every match must contain. Per slice of texts an
inverted index from trigram to texts is built, postings are intersected and united as the query says, and only the
remaining candidates meet the pattern itself, over their whole text. A rule without mandatory trigrams scans all.

Defined results: null and empty texts have no span; spans are [start, end) in code points, by start, then kind in the
rules' order; repeated rows are scanned one by one; other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import functools
import hashlib
import re
from collections.abc import Callable, Iterator
from dataclasses import dataclass
from re import _constants as C
from re import _parser as parser

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import slices, texts_of

#: Literal strings that a part of a pattern may stand for before it counts as unknown.
MOST_STRINGS = 24

# Queries are None (anything), a trigram, or ("and" | "or", frozenset of queries).


def _join(kind: str, parts) -> object:
    parts = set(parts)
    if kind == "or" and None in parts:
        return None
    parts.discard(None)
    flat = {y for x in parts for y in (x[1] if isinstance(x, tuple) and x[0] == kind else [x])}
    return None if not flat else next(iter(flat)) if len(flat) == 1 else (kind, frozenset(flat))


def _of_strings(strings: set[str]) -> object:
    """What a match must contain if it contains one of these strings."""
    return _join("or", [_join("and", [s[k : k + 3] for k in range(len(s) - 2)]) for s in strings]) if strings else None


def _strings(op, arg) -> set[str] | None:
    """The lower-cased strings that one element stands for, if they are few."""
    if op is C.LITERAL:
        return {chr(arg).lower()}
    if op is C.IN and all(k in (C.LITERAL, C.RANGE) for k, _ in arg):
        found = {chr(c).lower() for k, v in arg for c in (range(v[0], v[1] + 1) if k is C.RANGE else [v])}
        return found if len(found) <= 8 else None
    return None


def _walk(items) -> tuple[set[str] | None, object]:
    """Of a sequence of parsed elements: the strings that it stands for, if few, and the query of its trigrams."""
    held, whole, needs = {""}, True, []
    for op, arg in items:
        if op in (C.AT, C.ASSERT, C.ASSERT_NOT):
            continue
        own, query = _strings(op, arg), None
        if op is C.SUBPATTERN:
            own, query = _walk(arg[3])
        elif op is C.BRANCH:
            ways = [_walk(x) for x in arg[1]]
            own = None if any(w[0] is None for w in ways) else set().union(*(w[0] for w in ways))
            query = _join("or", [w[1] if w[0] is None else _join("and", [w[1], _of_strings(w[0])]) for w in ways])
        elif op in (C.MAX_REPEAT, C.MIN_REPEAT, C.POSSESSIVE_REPEAT):
            low, high, inner = arg
            part, query = _walk(inner)
            query = query if low else None
            if part is not None and low == high == 1:
                own = part
            elif part is not None and (low, high) == (0, 1):
                own = part | {""}
            elif part is not None and low == high and len(part) ** int(low) <= MOST_STRINGS:
                own = {""}
                for _ in range(int(low)):
                    own = {a + b for a in own for b in part}
            elif part is not None and low and len(part) <= MOST_STRINGS:
                query = _join("and", [query, _of_strings(part)])
        needs.append(query)
        if own is not None and len(held) * len(own) <= MOST_STRINGS:
            held = {a + b for a in held for b in own}
        else:
            needs.append(_of_strings(held))
            if own is not None and len(own) <= MOST_STRINGS:
                held, whole = own, False
            else:
                held, whole = {""}, False
    return (held, _join("and", needs)) if whole else (None, _join("and", [*needs, _of_strings(held)]))


def trigram_query(pattern: str, flags: int = 0) -> object:
    """The Boolean query over lower-case trigrams that a text with a match satisfies; None: no trigram is mandatory."""
    strings, query = _walk(parser.parse(pattern, flags))
    return query if strings is None else _join("and", [query, _of_strings(strings)])


def _trigrams(query: object) -> set[str]:
    return set() if query is None else {query} if isinstance(query, str) else set().union(*map(_trigrams, query[1]))


@dataclass(frozen=True)
class Rule:
    """keep: what a found match must satisfy besides; a match that fails is dropped and not tried again."""

    kind: str
    pattern: str
    keep: Callable[[re.Match], bool] | None = None
    base: bool = False


#: Fixed patterns and lengths of the base kinds, in their order, then further public formats of credentials.
RULES = (
    Rule("assign", r"""(?ai:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", lambda m: len(m[2]) >= 6, True),
    Rule("access", r"AKIA[A-Z0-9]+", lambda m: m.end() - m.start() >= 20, True),
    Rule("hex", r"[0-9a-f]{24,}", None, True),
    Rule("private_key", r"-----BEGIN [A-Z ]*PRIVATE KEY-----"),
    Rule("host_token", r"gh[opsru]_[A-Za-z0-9]{36,}"),
    Rule("chat_token", r"xox[abprs]-[A-Za-z0-9-]{10,}"),
    Rule("signed_token", r"eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}"),
    Rule("map_key", r"AIza[0-9A-Za-z_-]{35}"),
    Rule("pay_key", r"sk_live_[0-9A-Za-z]{16,}"),
    Rule("url_login", r"[a-z]{2,12}://[^\s/:@]{1,64}:[^\s/:@]{1,128}@[A-Za-z0-9.-]+"),
)


class Scanner:
    """Rules with their queries and one table from trigram code to number."""

    def __init__(self, rules: tuple[Rule, ...] = RULES):
        self.rules = rules
        self.patterns = [re.compile(r.pattern) for r in rules]
        self.queries = [trigram_query(r.pattern) for r in rules]
        self.number = {t: k for k, t in enumerate(sorted(t for t in set().union(*map(_trigrams, self.queries)) if t.isascii()))}
        self.code = np.full(1 << 24, -1, np.int16)
        for t, k in self.number.items():
            self.code[int.from_bytes(t.encode(), "big")] = k

    def postings(self, texts: list[bytes]) -> np.ndarray:
        """A row of flags for each trigram: which texts contain it, in any case of A-Z."""
        found = np.zeros((len(self.number), len(texts)), bool)
        data = np.frombuffer(b"\n\n".join(t.lower() for t in texts), np.uint8)
        if len(data) < 3:
            return found
        begins = np.cumsum([0, *(len(t) + 2 for t in texts[:-1])])
        for at in range(0, len(data) - 2, 1 << 22):
            x = data[at : at + (1 << 22) + 2].astype(np.int32)
            number = self.code[x[:-2] << 16 | x[1:-1] << 8 | x[2:]]
            here = np.flatnonzero(number >= 0)
            found[number[here], np.searchsorted(begins, here + at, "right") - 1] = True
        return found

    def candidates(self, query: object, found: np.ndarray) -> np.ndarray:
        if query is None:
            return np.ones(found.shape[1], bool)
        if isinstance(query, str):
            return found[self.number[query]] if query in self.number else np.ones(found.shape[1], bool)
        return functools.reduce(np.logical_and if query[0] == "and" else np.logical_or, [self.candidates(x, found) for x in query[1]])

    def scan(self, texts: list[bytes]) -> list[list[tuple[int, int, int]]]:
        """(start, number of the rule, end) of each text's spans, in order."""
        found = self.postings(texts)
        out: list[list[tuple[int, int, int]]] = [[] for _ in texts]
        text: dict[int, str] = {}
        for n, (rule, pattern, query) in enumerate(zip(self.rules, self.patterns, self.queries, strict=True)):
            for k in np.flatnonzero(self.candidates(query, found)).tolist():
                if query is None:  # scanned fully, and not kept as text
                    whole = text[k] if k in text else texts[k].decode()
                else:
                    whole = text[k] if k in text else text.setdefault(k, texts[k].decode())
                out[k] += [(m.start(), n, m.end()) for m in pattern.finditer(whole) if rule.keep is None or rule.keep(m)]
        for spans in out:
            spans.sort()
        return out


@functools.cache
def _scanner() -> Scanner:
    return Scanner()


def _listed(spans, rules) -> str:
    return ",".join(f"{rules[n].kind}:{a}:{b}" for a, n, b in spans)


def find_secrets(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, spans: array of (kind, start, end, base) of every document."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        s = _scanner()
        kind = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64()), ("base", pa.bool_())]))
        for b in slices(batches):
            found = s.scan(b.column("text").cast(pa.binary()).to_pylist())
            rows = [[{"kind": s.rules[n].kind, "start": a, "end": e, "base": s.rules[n].base} for a, n, e in spans] for spans in found]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(rows, kind)], ["doc_id", "spans"])

    return texts_of(docs, id_col, text_col).mapInArrow(run, "doc_id long, spans array<struct<kind: string, start: long, end: long, base: boolean>>")


def digest(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, counts by base kind, SHA-256 of the base spans, and all spans as one string."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        s = _scanner()
        kinds = [n for n, r in enumerate(s.rules) if r.base]
        for b in slices(batches):
            found = s.scan(b.column("text").cast(pa.binary()).to_pylist())
            base = [[x for x in spans if s.rules[x[1]].base] for spans in found]
            counts = [pa.array([sum(x[1] == n for x in spans) for spans in base], pa.int64()) for n in kinds]
            hashed = [hashlib.sha256(_listed(x, s.rules).encode()).hexdigest() for x in base]
            names = ["doc_id", *(f"n_{s.rules[n].kind}" for n in kinds), "base_sha256", "spans"]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), *counts, pa.array(hashed, pa.string()), pa.array([_listed(x, s.rules) for x in found], pa.string())], names)

    return texts_of(docs, id_col, text_col).mapInArrow(run, "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string")
