"""Secret scans through a trigram inverted index.

From each rule's regular expression a Boolean query over lower-cased byte trigrams is derived: literals give conjunctions,
alternatives disjunctions, optional parts and character classes nothing. Every segment (a bounded run of rows) gets an inverted
index of the trigrams that some rule asks for; a rule's postings are intersected and joined, and only the candidate rows are
verified with the expression itself. A rule without a mandatory trigram has no query and scans every row fully. Queries are
sound for any expression: trigrams never reach over a class, a repeat or an unknown part.

Offsets are code points, end exclusive. Null texts count as empty: no spans. Repeated rows are kept.
"""

from __future__ import annotations

import hashlib
import re
import re._constants as rc
import re._parser as rp
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import held, slices

#: Bytes of text in an index segment; a longer row is a segment of its own.
SEGMENT_BYTES = 1 << 20


@dataclass(frozen=True)
class Rule:
    """kind, expression over UTF-8 bytes, and the least length of a group (0: the match) for a match to count."""

    kind: str
    pattern: bytes
    group: int = 0
    least: int = 0


# The base rules, in the order in which equal starts are listed.
BASE = (
    Rule("assign", rb"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 8),
    Rule("access", rb"AKIA[A-Z0-9]+", 0, 16),
    Rule("hex", rb"[0-9a-f]+", 0, 32),
)
# Widely known credential formats, added to the base rules.
ADDED = (
    Rule("private_key", rb"-----BEGIN (?:[A-Z]+ )*PRIVATE KEY-----"),
    Rule("repo_token", rb"gh[pousr]_[A-Za-z0-9]{36,}"),
    Rule("chat_token", rb"xox[abprs]-[A-Za-z0-9-]{10,}"),
    Rule("web_token", rb"eyJ[A-Za-z0-9_-]{8,}\.eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}"),
    Rule("payment_key", rb"[sr]k_(?:live|test)_[A-Za-z0-9]{16,}"),
    Rule("map_key", rb"AIza[A-Za-z0-9_-]{35}"),
)

Query = frozenset  # of alternatives, each a frozenset of trigrams; None: no restriction

#: Strings that a part may stand for before it counts as unknown, and alternatives that a conjunction may multiply out to.
MOST_STRINGS, MOST_ALTERNATIVES = 64, 64


def _demand(strings: set[bytes] | None) -> list[Query]:
    """What a text that holds one of the strings must show; nothing if one of them is too short for a trigram."""
    if not strings or min(map(len, strings)) < 3:
        return []
    return [frozenset(frozenset(s[i : i + 3] for i in range(len(s) - 2)) for s in strings)]


def _class(members) -> set[bytes] | None:
    """The bytes of a character class, A-Z lowered; None for negated or named ones."""
    out: set[bytes] = set()
    for kind, v in members:
        if kind is rc.LITERAL:
            out.add(bytes([v]).lower())
        elif kind is rc.RANGE:
            out |= {bytes([c]).lower() for c in range(v[0], v[1] + 1)}
        else:
            return None
    return out


def _either(branches: list[tuple[set[bytes] | None, list[Query]]]) -> list[Query]:
    """The demand of alternatives: one for all of them, or none if a branch demands nothing."""
    every: set = set()
    for exact, demands in branches:
        queries = sorted(_demand(exact) if exact is not None else demands, key=len)
        if not queries:
            return []
        joint = queries[0]
        for q in queries[1:]:  # all conjuncts of the branch, as far as their product stays small
            if len(joint) * len(q) <= MOST_ALTERNATIVES:
                joint = frozenset(x | y for x in joint for y in q)
        every |= joint
    return [frozenset(every)]


def _part(op, value) -> tuple[set[bytes] | None, list[Query]]:
    """One item of an expression: the strings it can match, or None and the queries that any match satisfies."""
    if op is rc.LITERAL:
        return {bytes([value]).lower()}, []
    if op is rc.IN:
        options = _class(value)
        return (options if options and len(options) <= 4 else None), []
    if op is rc.AT:
        return {b""}, []
    if op is rc.SUBPATTERN:
        return _strings(value[3])
    if op is rc.BRANCH:
        branches = [_strings(branch) for branch in value[1]]
        if all(exact is not None for exact, _ in branches):
            options = set().union(*(exact for exact, _ in branches))
            if len(options) <= MOST_STRINGS:
                return options, []
        return None, _either(branches)
    if op in (rc.MAX_REPEAT, rc.MIN_REPEAT):
        least, most, inside = value
        exact, demands = _strings(inside)
        if (least, most) == (1, 1):
            return exact, demands
        if (least, most) == (0, 1) and exact is not None:
            return exact | {b""}, []
        if least == 0:
            return None, []
        return None, demands if exact is None else _demand(exact)
    return None, []


def _strings(tree) -> tuple[set[bytes] | None, list[Query]]:
    """The strings a sequence can match, or None and its demands.

    Only parts that follow each other directly and are known to the letter are joined. A part that isn't ends the run before
    it, and the next run begins with nothing, so no trigram reaches over a class, a repeat or an unknown part.
    """
    run, whole, demands = {b""}, True, []
    for op, value in tree:
        exact, more = _part(op, value)
        if exact is not None and len(run) * len(exact) <= MOST_STRINGS:
            run = {r + e for r in run for e in exact}
            continue
        demands += _demand(run) + more
        run, whole = exact if exact is not None else {b""}, False
    return (run, []) if whole else (None, demands + _demand(run))


def trigram_query(pattern: bytes) -> list[Query] | None:
    """A conjunction of queries, each a disjunction of trigram sets; None if the expression demands no trigram.

    Every text in which the expression matches satisfies it: trigrams come from mandatory parts only.
    """
    exact, demands = _strings(rp.parse(pattern))
    return (_demand(exact) if exact is not None else demands) or None


class Scanner:
    def __init__(self, rules: tuple[Rule, ...]):
        self.rules = rules
        self.compiled = [re.compile(r.pattern) for r in rules]
        self.queries = [trigram_query(r.pattern) for r in rules]
        self.grams = sorted({g for q in self.queries if q for part in q for alternative in part for g in alternative})
        self.number = {g: i for i, g in enumerate(self.grams)}
        codes = np.array([g[0] << 16 | g[1] << 8 | g[2] for g in self.grams], np.int64)
        self.wanted = np.zeros(1 << 24, np.uint8 if len(codes) < 255 else np.uint16)
        self.wanted[codes] = np.arange(1, len(codes) + 1)
        self.lower = np.arange(256, dtype=np.uint8)
        self.lower[65:91] += 32
        self.digits = bytes(49 if chr(b) in "0123456789abcdef" else 48 for b in range(256))

    def postings(self, data: np.ndarray, offsets: np.ndarray) -> dict[int, np.ndarray]:
        """Trigram number to the rows of the segment that have it."""
        if len(data) < 3:
            return {}
        low = self.lower[data].astype(np.uint32)
        code = (low[:-2] << 16) | (low[1:-1] << 8) | low[2:]
        hit = self.wanted[code]
        at = np.flatnonzero(hit)
        row = np.searchsorted(offsets, at, side="right") - 1
        inside = at + 3 <= offsets[row + 1]
        pairs = np.unique(hit[at[inside]].astype(np.int64) * len(offsets) + row[inside])
        grams, rows = pairs // len(offsets), pairs % len(offsets)
        edges = np.flatnonzero(np.diff(grams, prepend=-1))
        return {int(grams[e]) - 1: r for e, r in zip(edges, np.split(rows, edges[1:]), strict=True)}

    def candidates(self, query: list[Query], postings: dict[int, np.ndarray]) -> np.ndarray:
        out, none = None, np.empty(0, np.int64)
        for part in query:
            found = none
            for alternative in part:
                lists = sorted((postings.get(self.number[g], none) for g in alternative), key=len)
                rows = lists[0]
                for other in lists[1:]:
                    if not len(rows):
                        break
                    rows = np.intersect1d(rows, other, assume_unique=True)
                found = np.union1d(found, rows)
            out = found if out is None else np.intersect1d(out, found, assume_unique=True)
        return out

    def _matches(self, k: int, text: bytes) -> list[tuple[int, int]]:
        r = self.rules[k]
        if r.pattern == b"[0-9a-f]+":
            return self._runs(text, r.least)
        return [m.span() for m in self.compiled[k].finditer(text) if m.end(r.group) - m.start(r.group) >= r.least]

    def _runs(self, text: bytes, least: int) -> list[tuple[int, int]]:
        """Whole runs of hexadecimal digits, by translation and search."""
        flags, out, at = text.translate(self.digits), [], 0
        while (s := flags.find(b"1" * least, at)) >= 0:
            at = flags.find(b"0", s)
            at = len(flags) if at < 0 else at
            out.append((s, at))
        return out

    def scan(self, texts: list[bytes], data: np.ndarray, offsets: np.ndarray) -> dict[int, list[tuple[int, int, int]]]:
        """Row to (start, rule, end) in bytes, for the rows of a segment that have a match."""
        postings, out = self.postings(data, offsets), {}
        for k, query in enumerate(self.queries):
            rows = range(len(texts)) if query is None else self.candidates(query, postings).tolist()
            for row in rows:
                for s, e in self._matches(k, texts[row]):
                    out.setdefault(row, []).append((s, k, e))
        return out


def _scanner(rules: tuple[Rule, ...]) -> Scanner:
    return held(("secrets", rules), lambda: Scanner(rules))


def _found(scanner: Scanner, texts: list[str | None]) -> list[list[tuple[int, int, int]]]:
    """For each text its (start, rule, end) in code points, by start and then rule."""
    raw = [(t or "").encode() for t in texts]
    out: list[list[tuple[int, int, int]]] = [[] for _ in raw]
    at = 0
    while at < len(raw):
        end, size = at, 0
        while end < len(raw) and (end == at or size + len(raw[end]) <= SEGMENT_BYTES):
            size += len(raw[end])
            end += 1
        segment = raw[at:end]
        offsets = np.cumsum([0, *map(len, segment)])
        for row, spans in scanner.scan(segment, np.frombuffer(b"".join(segment), np.uint8), offsets).items():
            text = segment[row]
            place = (lambda i: i) if len(text) == len(texts[at + row]) else (lambda i, text=text: len(text[:i].decode()))
            out[at + row] = sorted((place(s), k, place(e)) for s, k, e in spans)
        at = end
    return out


def secret_spans(docs: DataFrame, *, rules: tuple[Rule, ...] = BASE + ADDED, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id and spans: array of (kind, start, end) by start, then by the rules' order, for every row."""

    def run(batches):
        scanner = _scanner(rules)
        kind = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())]))
        for b in slices(batches):
            rows = [[{"kind": rules[k].kind, "start": s, "end": e} for s, k, e in spans] for spans in _found(scanner, b.column(1).to_pylist())]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(rows, kind)], names=[id_col, "spans"])

    src = docs.select(F.col(id_col), F.col(text_col).cast("string").alias("text"))
    return src.mapInArrow(run, f"`{id_col}` {dict(src.dtypes)[id_col]}, spans array<struct<kind:string,start:long,end:long>>")


def secret_digest(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, counts of the base kinds, the base spans' digest, and all spans as one string."""
    found = secret_spans(docs, id_col=id_col, text_col=text_col)
    written = lambda spans: F.concat_ws(",", F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))))
    base = F.filter("spans", lambda s: s["kind"].isin([r.kind for r in BASE]))
    count = lambda kind: F.size(F.filter("spans", lambda s: s["kind"] == kind)).cast("long")
    return found.select(id_col, *[count(r.kind).alias(f"n_{r.kind}") for r in BASE], F.sha2(written(base).cast("binary"), 256).alias("base_sha256"), written(F.col("spans")).alias("spans"))


def redact(docs: DataFrame, *, rules: tuple[Rule, ...] = BASE + ADDED, text_col: str = "text", length_col: str | None = "n_chars", mask: Callable[[str], str] = "[{}]".format) -> DataFrame:
    """docs with every span replaced by its kind in brackets (of overlapping spans the earliest, and of equal starts the longest,
    names the joint span); n_chars follows the text where that column exists. Null texts stay null; all rows and columns stay."""
    schema = docs.schema
    text_at = docs.columns.index(text_col)

    def run(batches):
        scanner = _scanner(rules)
        for b in slices(batches):
            texts = b.column(text_at).to_pylist()
            for i, spans in enumerate(_found(scanner, texts)):
                if not spans:
                    continue
                out, at = [], 0
                for s, k, e in sorted(spans, key=lambda x: (x[0], -x[2])):
                    if s >= at:
                        out += [texts[i][at:s], mask(rules[k].kind)]
                    at = max(at, e)
                texts[i] = "".join(out) + texts[i][at:]
            yield pa.RecordBatch.from_arrays([pa.array(texts, pa.string()) if c == text_at else b.column(c) for c in range(b.num_columns)], names=b.schema.names)

    out = docs.mapInArrow(run, schema)
    if length_col and length_col in docs.columns:
        out = out.withColumn(length_col, F.when(F.col(text_col).isNull(), F.col(length_col)).otherwise(F.length(text_col)).cast(schema[length_col].dataType))
    return out
