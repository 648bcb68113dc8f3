"""Token counts by prefix dynamic programming over a byte-level BPE vocabulary.

For a piece of text (one match of the split pattern) the table over its byte prefixes holds the last token of the prefix's
encoding and the number of tokens. The last token is the one suffix token t that may follow the last token of what stands
before it; two tokens may stand side by side exactly if encoding their joined bytes gives these two again. So every prefix's
count is exact. Stored prefix counts (`prefix_counts`) answer budget and truncation questions for any budget by array functions
alone (`fits`, `truncate`), without a second encoding. Prefix tables take steps in proportion to a text's bytes.

Nulls count as empty text (0 bytes, 0 tokens). Repeated rows are kept. Other columns are not touched.
"""

from __future__ import annotations

import json
import re
from collections.abc import Iterator
from functools import cache
from itertools import accumulate

import pyarrow as pa
import regex
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import held, slices

#: Pieces whose counts a worker remembers; beyond it the older half is forgotten. Longer pieces aren't remembered, so a memory's
#: bytes are bounded too (results do not change).
REMEMBERED_PIECES = 600_000
REMEMBERED_PAIRS = 300_000
LONGEST_REMEMBERED = 48

# Fixed value: the split pattern of byte-level BPE.
SPLIT = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""


@cache
def _basic_split() -> tuple[re.Pattern, re.Pattern]:
    """SPLIT for texts within the basic plane, with its classes spelled out (three times as fast), and a finder of other texts."""
    plane = "".join(map(chr, [*range(0xD800), *range(0xE000, 0x10000)]))

    def spelled(of: str) -> str:
        runs: list[list[int]] = []
        for c in map(ord, regex.findall(of, plane)):
            if runs and runs[-1][1] == c - 1:
                runs[-1][1] = c
            else:
                runs.append([c, c])
        return "".join(f"\\u{a:04x}-\\u{b:04x}" for a, b in runs)

    classes = {r"[^\s\p{L}\p{N}]": "[^{S}{L}{N}]", r"\p{L}": "[{L}]", r"\p{N}": "[{N}]", r"\S": "[^{S}]", r"\s": "[{S}]"}
    pattern = SPLIT
    for old, new in classes.items():
        pattern = pattern.replace(old, new)
    for name, of in (("L", r"\p{L}"), ("N", r"\p{N}"), ("S", r"\s")):
        pattern = pattern.replace("{%s}" % name, spelled(of))
    return re.compile(pattern), re.compile("[\U00010000-\U0010ffff]")


def splitter(pattern: str):
    """A function from a text to its pieces."""
    full = regex.compile(pattern)
    if pattern != SPLIT:
        return full.findall
    basic, beyond = _basic_split()
    return lambda text: full.findall(text) if beyond.search(text) else basic.findall(text)


def _printable_bytes() -> dict[str, int]:
    """Characters that stand for bytes in the vocabulary file: printable Latin-1 for itself, the others from U+0100 on."""
    shown = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or b >= 174]
    hidden = [b for b in range(256) if b not in set(shown)]
    return {chr(b): b for b in shown} | {chr(256 + i): b for i, b in enumerate(hidden)}


class Remembered(dict):
    """A bounded memory of a function's values in two generations: what is asked for again outlives the older half.

    Values of keys longer than `longest` are worked out each time.
    """

    def __init__(self, f, limit: int, longest: int = LONGEST_REMEMBERED):
        super().__init__()
        self.f, self.limit, self.older, self.longest = f, limit // 2, {}, longest

    def __missing__(self, key):
        if len(key) > self.longest:
            return self.f(key)
        value = self.older.get(key)
        if value is None:
            value = self.f(key)
        self.keep(key, value)
        return value

    def keep(self, key, value) -> None:
        if len(self) >= self.limit:
            self.older = dict(self)
            self.clear()
        self[key] = value

    def learn(self, keys: set, values_of) -> None:
        """Work out the values of all keys that aren't remembered at once, by values_of(list of keys)."""
        fresh = [k for k in keys.difference(self).difference(self.older) if len(k) <= self.longest]
        for key, value in zip(fresh, values_of(fresh), strict=True):
            self.keep(key, value)


class PrefixCounter:
    """Exact token counts of every prefix for the vocabulary in a tokenizer JSON file."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        back = _printable_bytes()
        as_bytes = lambda s: bytes(back[c] for c in s)
        pairs = [m if isinstance(m, list) else m.split(" ") for m in spec["model"]["merges"]]
        self.pair_rank = {(as_bytes(a), as_bytes(b)): i for i, (a, b) in enumerate(pairs)}
        self.tokens = {bytes([b]) for b in range(256)} | {a + b for a, b in self.pair_rank}
        self.heads = {t[:k]: False for t in self.tokens for k in range(1, len(t))} | dict.fromkeys(self.tokens, True)
        self.specials = [t["content"] for t in spec.get("added_tokens", [])]
        self.special_split = regex.compile("|".join(map(regex.escape, sorted(self.specials, key=len, reverse=True)))) if self.specials else None
        self.split, self.pieces = regex.compile(SPLIT), splitter(SPLIT)
        self.parts = {a + b: (a, b) for (a, b) in reversed(self.pair_rank)}
        self.space, self.short = regex.compile(r"\s+"), regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d")
        self.right_edge = Remembered(lambda t: self._edge(t, 1), len(self.tokens))
        self.left_edge = Remembered(lambda t: self._edge(t, 0), len(self.tokens))
        self.fits = Remembered(lambda ab: self._fit(*ab), REMEMBERED_PAIRS)
        self.counts = Remembered(lambda piece: self.prefix_table(piece.encode())[-1], REMEMBERED_PIECES)

    def _edge(self, token: bytes, side: int) -> list[tuple[bytes, float]]:
        """The parts that stand at one edge of a token while it is merged, and the rank at which each is taken up, in time order."""
        out, until = [], float("inf")
        while True:
            out.append((token, until))
            if token not in self.parts:
                return out[::-1]
            parts = self.parts[token]
            until, token = self.pair_rank[parts], parts[side]

    def _fit(self, left: bytes, right: bytes) -> bool:
        """Whether no merge crosses the border: each token forms as it would alone, since at no time do the parts beside the
        border make a pair of lower rank than those that take them up (of equal pairs the left one goes first)."""
        a, b, rank, i, j = self.right_edge[left], self.left_edge[right], self.pair_rank.get, 0, 0
        while True:
            (x, x_until), (y, y_until) = a[i], b[j]
            crossing = rank((x, y))
            if crossing is not None and crossing < x_until and crossing <= y_until:
                return False
            if x_until <= y_until:
                i += 1
                if i == len(a):
                    return True
            else:
                j += 1

    def merged(self, data: bytes) -> list[bytes]:
        """Plain BPE by repeated merging of the pair of lowest rank, leftmost first; the tests hold the tables against it."""
        parts = [data[i : i + 1] for i in range(len(data))]
        rank = self.pair_rank.get
        while len(parts) > 1:
            best = min(((r, i) for i in range(len(parts) - 1) if (r := rank((parts[i], parts[i + 1]))) is not None), default=None)
            if best is None:
                break
            i = best[1]
            parts[i : i + 2] = [parts[i] + parts[i + 1]]
        return parts

    def prefix_table(self, data: bytes) -> list[int]:
        """Token count of every byte prefix of one piece, index 0 to len(data)."""
        n = len(data)
        counts, last = [0] * (n + 1), [None] * (n + 1)
        heads, fits = self.heads, self.fits
        for start in range(n):
            before, count = last[start], counts[start] + 1
            for end in range(start + 1, n + 1):
                token = data[start:end]
                whole = heads.get(token)
                if whole is None:
                    break
                if whole and last[end] is None and (before is None or fits[before, token]):
                    counts[end], last[end] = count, token
        return counts

    def _segments(self, text: str) -> Iterator[tuple[int, str, bool]]:
        """Start, string and whether it is a special token, in order."""
        at = 0
        for m in self.special_split.finditer(text) if self.special_split else ():
            if m.start() > at:
                yield at, text[at : m.start()], False
            yield m.start(), m[0], True
            at = m.end()
        if at < len(text):
            yield at, text[at:], False

    def count(self, text: str) -> int:
        get, find = self.counts.__getitem__, self.pieces
        if not any(s in text for s in self.specials):
            return sum(map(get, find(text)))
        return sum(1 if special else sum(map(get, find(s))) for _, s, special in self._segments(text))

    def at_prefixes(self, text: str) -> list[int]:
        """Tokens of text[:k] for every k from 0 to len(text).

        A special string counts as one token from its last character on; before that its characters are ordinary text.
        """
        out, before, plain = [0], 0, ""
        for _, segment, special in self._segments(text):
            if special:
                start = before - self.count(plain)
                out += [start + c for c in self._plain_prefixes(plain + segment)[len(plain) + 1 : -1]] + [before + 1]
                plain = ""
            else:
                out += [before + c for c in self._plain_prefixes(segment)[1:]]
                plain = segment
            before = out[-1]
        return out

    def _plain_prefixes(self, text: str) -> list[int]:
        out, done, run_end = [0], 0, 0
        for m in self.split.finditer(text):
            piece, s = m[0], m.start()
            blanks = self.space.match(piece)
            lead = blanks.end() if blanks else 0
            if lead and s >= run_end:  # a run of white space begins: where a prefix ends in it, its part of the run is one piece
                run = self.space.match(text, s)[0]
                before_run, run_start, run_end = done, s, s + len(run)
                sizes = list(accumulate((len(c.encode()) for c in run), initial=0))
                run_table = self.prefix_table(run.encode())
            table, n_bytes, contraction = self.prefix_table(piece.encode()), 0, self.short.fullmatch(piece)
            for k, c in enumerate(piece, 1):
                n_bytes += len(c.encode())
                if k <= lead:
                    out.append(before_run + run_table[sizes[s + k - run_start]])
                elif contraction:  # cut short it splits otherwise
                    out.append(done + sum(map(self.counts.__getitem__, self.pieces(piece[:k]))))
                else:
                    out.append(done + table[n_bytes])
            done += table[-1]
        return out


def counter(path: str) -> PrefixCounter:
    """One counter for each worker process and vocabulary."""
    return held(("counts", path), lambda: PrefixCounter(path))


def token_counts(docs: DataFrame, vocabulary: str, *, id_col: str = "doc_id", text_col: str = "text", limit: int = 512) -> DataFrame:
    """id, n_bytes, n_tokens, over_limit for every row; one narrow pass, no shuffle."""

    def run(batches):
        count = counter(vocabulary).count
        for b in slices(batches):
            texts = b.column(1).to_pylist()
            n = [count(t) if t else 0 for t in texts]
            yield pa.RecordBatch.from_arrays(
                [b.column(0), b.column(2), pa.array(n, pa.int64()), pa.array([c > limit for c in n], pa.bool_())],
                names=[id_col, "n_bytes", "n_tokens", "over_limit"],
            )

    src = docs.select(F.col(id_col), F.col(text_col).cast("string").alias("text"), F.coalesce(F.octet_length(F.col(text_col)), F.lit(0)).cast("long").alias("n_bytes"))
    kind = dict(src.dtypes)[id_col]
    return src.mapInArrow(run, f"`{id_col}` {kind}, n_bytes long, n_tokens long, over_limit boolean")


def prefix_counts(vocabulary: str, text: Column) -> Column:
    """Token count of every prefix of a text (index 0 to its length in code points), as an array: the stored table of the operator.
    Null text gives the table of the empty text."""

    @F.pandas_udf("array<int>")
    def table(s):
        import pandas as pd

        return pd.Series([counter(vocabulary).at_prefixes(t or "") for t in s])

    return table(text)


def fits(counts: Column, budget: Column | int) -> Column:
    """Code points of the longest prefix that takes at most budget tokens, from a stored table: array functions, no encoding.

    Counts needn't grow with the prefix, so the last one within the budget is taken; budgets under 0 give 0.
    """
    return F.coalesce(F.array_max(F.transform(counts, lambda c, at: F.when(c <= budget, at))), F.lit(0))


def truncate(text: Column, counts: Column, budget: Column | int) -> Column:
    """The longest prefix of a text whose own encoding takes at most budget tokens, from its stored table; null stays null."""
    return F.substring(text, F.lit(1), fits(counts, budget))


def truncate_to_budget(vocabulary: str, text: Column, budget: Column | int) -> Column:
    """truncate for a text whose table isn't stored."""
    return truncate(text, prefix_counts(vocabulary, text), budget)
