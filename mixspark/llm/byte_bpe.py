"""Byte-level BPE encoding and decoding with a hierarchical-bitmap rank queue.

Pairs wait in buckets by merge rank; a bitmap with summary levels finds the lowest rank that has a bucket by a
few find-first-set steps. A bucket holds positions of a linked list of parts, taken leftmost first; entries whose pair has
changed meanwhile are stale and skipped. Each merge costs a constant number of word operations plus its share of sorting a
bucket, so a piece of a million bytes takes n log n steps, not n squared. The pieces of many texts share one queue, so its
steps are shared, too.

Nulls are encoded as empty text: no ids, and the hash of nothing. Repeated rows are kept.
"""

from __future__ import annotations

import base64
import hashlib
from bisect import bisect_right
from collections.abc import Iterator
from itertools import accumulate

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import held, slices
from .token_counts import SPLIT, Remembered, splitter

#: Pieces whose ids a worker remembers, long ones excepted; beyond it the older half is forgotten (results do not change).
REMEMBERED_PIECES = 600_000
#: Characters of texts whose new pieces go through one queue.
TOGETHER = 1 << 17
#: Bits of a word of the bitmap, as a power of two: Python's integers make wide words as cheap as 64-bit ones.
WORD = 8


class ByteBPE:
    """Encoder and decoder for a file of base64 tokens with ranks."""

    def __init__(self, path: str, pattern: str = SPLIT):
        with open(path, "rb") as f:
            self.rank = {base64.b64decode(t): int(r) for t, r in (line.split() for line in f if line.strip())}
        top = max(self.rank.values()) + 1
        self.token = [b""] * top
        for t, r in self.rank.items():
            self.token[r] = t
        self.decimal = [b"%d " % r for r in range(top)]
        self.words = [0] * ((top >> WORD) + 1)  # a bit for each rank whose bucket is filled; all empty between pieces
        self.single = np.array([self.rank.get(bytes([a]), -1) for a in range(256)], np.int32)
        self.double = np.array([self.rank.get(bytes([a, b]), -1) for a in range(256) for b in range(256)], np.int32)
        self.pieces = splitter(pattern)
        self.ids = Remembered(lambda piece: tuple(self.encode_piece(piece.encode())), REMEMBERED_PIECES)
        self.written = Remembered(lambda piece: self._written([piece])[0], REMEMBERED_PIECES)
        self.other: dict[str, bytes] = {}  # what pieces decode to, where that isn't their own bytes

    def encode_piece(self, data: bytes) -> list[int]:
        return self.encode_pieces([data])[0]

    def encode_pieces(self, pieces: list[bytes]) -> list[list[int]]:
        """The ids of each piece. One queue takes the pairs of all pieces: no pair reaches over a border, and whatever is merged in
        one piece leaves the others as they are, so in each the lowest rank still goes first."""
        out = [[self.rank[d]] if d in self.rank else None for d in pieces]
        queued = [at for at, ids in enumerate(out) if ids is None and pieces[at]]
        if not queued:
            return [ids or [] for ids in out]
        data = b"".join([pieces[at] for at in queued])
        ends = list(accumulate(len(pieces[at]) for at in queued))
        n, rank, words, low = len(data), self.rank.get, self.words, (1 << WORD) - 1
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        border = bytearray(n + 1)
        for e in ends:
            border[e] = 1
            if e < n:
                before[e] = -1
        shown = np.frombuffer(data, np.uint8).astype(np.int32)
        token = self.single[shown].tolist()  # the token of the part at a position
        first = self.double[(shown[:-1] << 8) | shown[1:]]
        first[np.array(ends[:-1], np.int64) - 1] = -1
        now = [*first.tolist(), -1]  # the rank of the pair at a position; -1: none
        order = np.argsort(first, kind="stable")
        order = order[np.searchsorted(first[order], 0) :]
        ranks, starts = np.unique(first[order], return_index=True)
        places, cuts = order.tolist(), [*starts.tolist(), len(order)]
        buckets: dict[int, list[int]] = {}
        summary = 0  # a bit for each word that isn't empty
        for at, r in enumerate(ranks.tolist()):
            buckets[r] = places[cuts[at] : cuts[at + 1]]
            summary |= 1 << (r >> WORD)
            words[r >> WORD] |= 1 << (r & low)
        while summary:
            w = (summary & -summary).bit_length() - 1
            x = words[w]
            r = (w << WORD) + (x & -x).bit_length() - 1
            words[w] = x = x & (x - 1)
            if not x:
                summary &= summary - 1
            bucket = buckets.pop(r)
            if len(bucket) > 1:
                bucket.sort()
            wait, until = [], 0
            for i in bucket:
                if now[i] != r:
                    continue  # stale
                if i < until:
                    wait.append(i)
                    continue
                j = after[i]
                k = after[i] = after[j]
                now[i] = now[j] = -1
                token[i] = least = r
                lower = False
                if not border[k]:
                    before[k] = i
                    q = rank(data[i : after[k]])
                    if q is not None:
                        now[i] = q
                        lower = q <= least
                        if q in buckets:
                            buckets[q].append(i)
                        else:
                            buckets[q] = [i]
                            summary |= 1 << (q >> WORD)
                            words[q >> WORD] |= 1 << (q & low)
                h = before[i]
                if h >= 0:
                    q = rank(data[h:k])
                    if q is None:
                        now[h] = -1
                    else:
                        now[h] = q
                        lower = lower or q <= least
                        if q in buckets:
                            buckets[q].append(h)
                        else:
                            buckets[q] = [h]
                            summary |= 1 << (q >> WORD)
                            words[q >> WORD] |= 1 << (q & low)
                if lower:  # a lower rank goes first: the rest of this piece waits again
                    until = ends[bisect_right(ends, i)]
            if wait:
                if r in buckets:
                    buckets[r] += wait
                else:
                    buckets[r] = wait
                    summary |= 1 << w
                    words[w] |= 1 << (r & low)
        i = 0
        for at, e in zip(queued, ends, strict=True):
            ids = out[at] = []
            while i < e:
                ids.append(token[i])
                i = after[i]
        return [ids or [] for ids in out]

    def _written(self, pieces: list[str]) -> list[bytes]:
        """Pieces' ids in decimal, each with a blank after it. The ids are decoded, too; only what differs from a piece is kept."""
        shown, decimal = [p.encode() for p in pieces], self.decimal
        out = []
        for piece, data, ids in zip(pieces, shown, self.encode_pieces(shown), strict=True):
            back = self.decode(ids)
            if back != data:
                self.other[piece] = back
            out.append(b"".join([decimal[i] for i in ids]))
        return out

    def round_trip(self, text: str) -> tuple[bytes, bytes]:
        """The ids of a text in decimal, each with a blank after it, and the bytes that they decode to."""
        return next(self.round_trips([text]))

    def round_trips(self, texts: list[str]) -> Iterator[tuple[bytes, bytes]]:
        """round_trip of each text. Pieces that aren't remembered are encoded together for texts of TOGETHER characters."""
        at = 0
        while at < len(texts):
            split, size = [], 0
            while at < len(texts) and size < TOGETHER:
                split.append(self.pieces(texts[at]))
                size += len(texts[at])
                at += 1
            self.written.learn(set().union(*split), self._written)
            for pieces in split:
                ids = b"".join(map(self.written.__getitem__, pieces))
                if self.other:
                    yield ids, b"".join([self.other.get(p) or p.encode() for p in pieces])
                else:
                    yield ids, "".join(pieces).encode()

    def encode(self, text: str) -> list[int]:
        return [i for piece in map(self.ids.__getitem__, self.pieces(text)) for i in piece]

    def decode(self, ids) -> bytes:
        return b"".join(map(self.token.__getitem__, ids))


def coder(path: str, pattern: str = SPLIT) -> ByteBPE:
    return held(("bpe", path, pattern), lambda: ByteBPE(path, pattern))


def encode(docs: DataFrame, ranks: str, *, pattern: str = SPLIT, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id and ids (array of int) for every row."""

    def run(batches):
        bpe = coder(ranks, pattern)
        for b in slices(batches):
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([bpe.encode(t or "") for t in b.column(1).to_pylist()], pa.list_(pa.int32()))], names=[id_col, "ids"])

    src = docs.select(F.col(id_col), F.col(text_col).cast("string").alias("text"))
    return src.mapInArrow(run, f"`{id_col}` {dict(src.dtypes)[id_col]}, ids array<int>")


def decode(encoded: DataFrame, ranks: str, *, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """id and text for every row of ids; null ids give empty text. Bytes that are no UTF-8 become U+FFFD."""

    def run(batches):
        bpe = coder(ranks)
        for b in slices(batches):
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([bpe.decode(i or ()).decode("utf-8", "replace") for i in b.column(1).to_pylist()], pa.string())], names=[id_col, "text"])

    src = encoded.select(id_col, F.col(ids_col).alias("ids"))
    return src.mapInArrow(run, f"`{id_col}` {dict(src.dtypes)[id_col]}, text string")


def round_trip(docs: DataFrame, ranks: str, *, pattern: str = SPLIT, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, n_tokens, ids_sha256, decoded_sha256: what encoding and then decoding the ids gives, as digests; one narrow pass."""

    def run(batches):
        bpe = coder(ranks, pattern)
        for b in slices(batches):
            n, ids_sha, text_sha = [], [], []
            for ids, back in bpe.round_trips([t or "" for t in b.column(1).to_pylist()]):
                n.append(ids.count(b" "))
                ids_sha.append(hashlib.sha256(ids[:-1]).hexdigest())
                text_sha.append(hashlib.sha256(back).hexdigest())
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(n, pa.int64()), pa.array(ids_sha, pa.string()), pa.array(text_sha, pa.string())], names=[id_col, "n_tokens", "ids_sha256", "decoded_sha256"])

    src = docs.select(F.col(id_col), F.col(text_col).cast("string").alias("text"))
    return src.mapInArrow(run, f"`{id_col}` {dict(src.dtypes)[id_col]}, n_tokens long, ids_sha256 string, decoded_sha256 string")
