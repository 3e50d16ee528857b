"""Byte-level BPE encoding and decoding with two-tier lookup.

A text is split into pre-tokens. One that is in the vocabulary as it stands is found by a minimal
perfect hash (hash and displace, one slot for each token). Others are merged from bytes: a heap of adjacent
pairs by rank over a doubly linked list. Both give what repeated merging of the lowest rank,
leftmost first, gives. Results are remembered in tables of bounded size.

Null texts are empty and have no ids. Rows are judged one by one: repeats, ties, null row ids and extra
columns of any name (an older ``token_ids`` or ``decoded`` is replaced) change nothing; very long texts are
encoded whole, a very long pre-token in n log n; an empty table gives an empty result. Text is never normalised; ids decode to its bytes.
"""

from __future__ import annotations

import base64
import hashlib
import heapq

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .pretokens import Recent
from .runtime import as_text, lean, with_field

SLICE = 512


class PerfectHash:
    """A minimal perfect hash of a fixed set of keys.

    Keys fall in small buckets; each bucket keeps the number that, mixed with its keys' hashes,
    sends them to free slots. A bucket of one key keeps its slot outright, as a negative number.
    """

    def __init__(self, keys: list[bytes], per_bucket: int = 4):
        self.n = len(keys)
        self.buckets = max(1, -(-self.n // per_bucket))
        self.shift = [0] * self.buckets
        groups: dict[int, list[tuple[int, int]]] = {}
        for i, k in enumerate(keys):
            h = xxhash.xxh3_64_intdigest(k)
            groups.setdefault(h % self.buckets, []).append((h, i))
        self.order = [-1] * self.n
        for b, group in sorted(groups.items(), key=lambda x: (-len(x[1]), x[0])):
            if len(group) == 1:
                break
            d = 0
            while len(slots := {self._at(h, d) for h, _ in group}) < len(group) or any(self.order[s] >= 0 for s in slots):
                d += 1
            self.shift[b] = d
            for h, i in group:
                self.order[self._at(h, d)] = i
        free = (s for s in range(self.n) if self.order[s] < 0)
        for b, group in sorted(groups.items()):
            if len(group) == 1:
                s = next(free)
                self.shift[b], self.order[s] = -1 - s, group[0][1]

    def _at(self, h: int, d: int) -> int:
        x = (h ^ d * 0x9E3779B97F4A7C15) * 0xBF58476D1CE4E5B9 & 0xFFFFFFFFFFFFFFFF
        return (x ^ x >> 31) % self.n

    def slot(self, key: bytes) -> int:
        h = xxhash.xxh3_64_intdigest(key)
        d = self.shift[h % self.buckets]
        return self._at(h, d) if d >= 0 else -1 - d


class Encoder:
    """Ranks of a byte-level vocabulary, with lookup in two tiers."""

    def __init__(self, ranks: dict[bytes, int], pattern: str):
        self.pattern, self.ranks = pattern, ranks
        tokens = sorted(ranks, key=ranks.__getitem__)
        self.hash = PerfectHash(tokens)
        self.token_at = [tokens[i] for i in self.hash.order]
        self.rank_at = [ranks[t] for t in self.token_at]
        self.decode_table = {str(r): t for t, r in ranks.items()}
        self._split = self._known = None

    def __getstate__(self):
        return {**self.__dict__, "_split": None, "_known": None}

    def rank(self, token: bytes) -> int | None:
        """The rank of a whole token, or None: one probe, then one comparison."""
        at = self.hash.slot(token)
        return self.rank_at[at] if self.token_at[at] == token else None

    def merge(self, piece: bytes) -> list[int]:
        """Ids of bytes that are no token as a whole.

        Parts are linked by ``after`` and ``before`` (offsets of their first bytes); the heap holds
        (rank, offset) of adjacent pairs, and ``now`` tells entries that still hold from stale ones.
        """
        get, n = self.ranks.get, len(piece)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        now = [get(piece[i : i + 2], -1) for i in range(n - 1)] + [-1]
        heap = [(r, i) for i, r in enumerate(now) if r >= 0]
        heapq.heapify(heap)
        while heap:
            r, i = heapq.heappop(heap)
            if now[i] != r:
                continue
            j = after[i]
            k = after[i] = after[j]
            now[i] = now[j] = -1
            if k < n:
                before[k] = i
                now[i] = new = get(piece[i : after[k]], -1)
                if new >= 0:
                    heapq.heappush(heap, (new, i))
            p = before[i]
            if p >= 0:
                now[p] = new = get(piece[p:k], -1)
                if new >= 0:
                    heapq.heappush(heap, (new, p))
        out, i = [], 0
        while i < n:
            out.append(self.ranks[piece[i : after[i]]])
            i = after[i]
        return out

    def piece(self, piece: str) -> str:
        """Ids of a pre-token, as decimals joined by commas."""
        raw = piece.encode()
        whole = self.rank(raw)
        return str(whole) if whole is not None else ",".join(map(str, self.merge(raw)))

    def encode(self, text: str) -> str:
        """Ids as decimals joined by commas."""
        if self._split is None:
            import regex

            self._split = regex.compile(self.pattern).findall
            self._known = Recent(self.piece)
        return ",".join(map(self._known.__getitem__, self._split(text)))

    def decode(self, ids: str) -> bytes:
        return b"".join(map(self.decode_table.__getitem__, ids.split(","))) if ids else b""


def load(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}


def _encoder(encoder: Encoder) -> Encoder:
    """One encoder for all tasks of a worker, so that what it remembers is kept between them."""
    key = (encoder.hash.n, tuple(encoder.rank_at[:64]), encoder.pattern)
    if _kept.get("key") != key:
        _kept.update(key=key, it=encoder)
    return _kept["it"]


_kept: dict = {}


def encoded(docs: DataFrame, encoder: Encoder, text: str = "text") -> DataFrame:
    """``docs`` with ``token_ids array<int>`` added (an older column of that name is replaced)."""
    kept = docs.drop("token_ids")

    def run(batches):
        e = _encoder(encoder)
        for b in (b.slice(lo, SLICE) for b in batches for lo in range(0, b.num_rows, SLICE)):
            ids = [np.fromstring(s, np.int32, sep=",") if s else np.zeros(0, np.int32) for s in (e.encode(t or "") for t in b.column(b.schema.get_field_index(text)).to_pylist())]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(ids, pa.list_(pa.int32()))], names=[*b.schema.names, "token_ids"])

    return kept.mapInArrow(lean(run), with_field(kept, "token_ids", "array<int>"))


def decoded(rows: DataFrame, encoder: Encoder) -> DataFrame:
    """``rows`` with ``token_ids`` decoded into ``decoded binary``; null ids give null."""
    kept = rows.drop("decoded")

    def run(batches):
        e = _encoder(encoder)
        for b in batches:
            out = [None if i is None else e.decode(",".join(map(str, i))) for i in b.column(b.schema.get_field_index("token_ids")).to_pylist()]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(out, pa.binary())], names=[*b.schema.names, "decoded"])

    return kept.mapInArrow(lean(run), with_field(kept, "decoded", "binary"))


def digest(docs: DataFrame, encoder: Encoder) -> DataFrame:
    def run(batches):
        e = _encoder(encoder)
        for b in (b.slice(lo, SLICE) for b in batches for lo in range(0, b.num_rows, SLICE)):
            ids = [e.encode(t) for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [b.column(0), pa.array([s.count(",") + 1 if s else 0 for s in ids], pa.int64()), pa.array([hashlib.sha256(s.encode()).hexdigest() for s in ids]), pa.array([hashlib.sha256(e.decode(s)).hexdigest() for s in ids])],
                names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"],
            )

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), as_text().alias("text")).mapInArrow(lean(run), "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
