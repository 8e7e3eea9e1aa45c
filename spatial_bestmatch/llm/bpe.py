"""Byte-level BPE with a two-tier lookup.

Tier one is a minimal perfect hash over the whole vocabulary: a pre-token that is an entry is one id. Tier two merges
the bytes of any other pre-token, held as a doubly linked list, with a heap of mergeable neighbours ordered by rank and
then by position. The ids equal those of the tiktoken library for the same ranks and pattern.

Nulls are empty texts; an empty text has no id. Unpaired surrogates cannot occur in Spark strings.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
from itertools import chain

import pyarrow as pa
import regex
import xxhash
from pyspark.sql import DataFrame

from .common import id_text, map_arrow, worker_cache

#: Entries kept of pre-tokens already encoded by a worker; when full it starts anew.
MEMO_LIMIT = 300_000


class MinimalPerfectHash:
    """Hash and displace: n keys to 0..n-1 without gaps. Buckets, largest first, take the first displacement that puts
    all their keys on free slots; buckets of one key are given a free slot directly (stored as -1 - slot)."""

    def __init__(self, keys: list[bytes], per_bucket: int = 2):
        self.n = n = max(1, len(keys))
        self.m = m = max(1, n // per_bucket)
        buckets: list[list[tuple[int, bytes]]] = [[] for _ in range(m)]
        for k in keys:
            h = xxhash.xxh3_64_intdigest(k)
            buckets[h % m].append((h, k))
        self.displace = displace = [0] * m
        self.keys: list[bytes | None] = [None] * n
        order = sorted(range(m), key=lambda b: -len(buckets[b]))
        free_from = 0
        for b in order:
            own = buckets[b]
            if not own:
                break
            if len(own) == 1:
                while self.keys[free_from] is not None:
                    free_from += 1
                displace[b] = -1 - free_from
                self.keys[free_from] = own[0][1]
                continue
            d = 1
            while True:
                slots = {self._mix(h, d) % n for h, _ in own}
                if len(slots) == len(own) and all(self.keys[s] is None for s in slots):
                    break
                d += 1
            displace[b] = d
            for h, k in own:
                self.keys[self._mix(h, d) % n] = k

    @staticmethod
    def _mix(h: int, d: int) -> int:
        h = (h ^ (d * 0x9E3779B97F4A7C15)) * 0xBF58476D1CE4E5B9 & 0xFFFFFFFFFFFFFFFF
        return h ^ (h >> 31)

    def slot(self, key: bytes) -> int:
        """The key's slot, or -1 for one outside the set."""
        h = xxhash.xxh3_64_intdigest(key)
        d = self.displace[h % self.m]
        s = -1 - d if d < 0 else self._mix(h, d) % self.n
        return s if self.keys[s] == key else -1


class ByteBPE:
    def __init__(self, ranks: dict[bytes, int], pattern: str):
        self.ranks, self.find = ranks, regex.compile(pattern).findall
        self.tokens = {i: t for t, i in ranks.items()}
        self.index = MinimalPerfectHash(list(ranks))
        self.rank_at = [ranks.get(k, -1) for k in self.index.keys]
        self.decimal = {i: str(i) for i in self.tokens}
        self.memo: dict[str, tuple[int, ...]] = {}

    def merge(self, piece: bytes) -> tuple[int, ...]:
        """Ids of a pre-token that is no entry itself."""
        ranks, n = self.ranks, len(piece)
        end = list(range(1, n + 1))  # of the segment that starts here; 0: merged away
        before = list(range(-1, n - 1))
        heap = []
        for i in range(n - 1):
            r = ranks.get(piece[i : i + 2])
            if r is not None:
                heap.append((r, i, i + 2))
        heapq.heapify(heap)
        while heap:
            _, i, stop = heapq.heappop(heap)
            mid = end[i]
            if not mid or mid >= stop or end[mid] != stop:  # one of the two has changed since
                continue
            end[i], end[mid] = stop, 0
            if stop < n:
                before[stop] = i
                far = end[stop]
                r = ranks.get(piece[i:far])
                if r is not None:
                    heapq.heappush(heap, (r, i, far))
            p = before[i]
            if p >= 0:
                r = ranks.get(piece[p:stop])
                if r is not None:
                    heapq.heappush(heap, (r, p, stop))
        out, i = [], 0
        while i < n:
            out.append(ranks[piece[i : end[i]]])
            i = end[i]
        return tuple(out)

    def piece_ids(self, piece: str) -> tuple[int, ...]:
        raw = piece.encode()
        s = self.index.slot(raw)
        return (self.rank_at[s],) if s >= 0 else self.merge(raw)

    def encode(self, text: str) -> list[int]:
        pieces, memo = self.find(text), self.memo
        new = [p for p in set(pieces) if p not in memo]
        if len(memo) + len(new) > MEMO_LIMIT:
            memo.clear()
            new = set(pieces)
        for p in new:
            memo[p] = self.piece_ids(p)
        return list(chain.from_iterable(map(memo.__getitem__, pieces)))

    def decode(self, ids: list[int]) -> bytes:
        return b"".join(map(self.tokens.__getitem__, ids))


def read(path: str, pattern: str) -> ByteBPE:
    """From a vocabulary file of lines `base64 rank`."""
    with open(path, "rb") as f:
        return ByteBPE({base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}, pattern)


def load(path: str, pattern: str) -> ByteBPE:
    return worker_cache(("bytes", path, pattern), lambda: read(path, pattern))


def encode_documents(docs: DataFrame, path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, ids array<int>) of every whole text."""

    def run(b: pa.RecordBatch) -> pa.RecordBatch:
        coder = load(path, pattern)
        ids = [coder.encode(t) for t in b.column("text").to_pylist()]
        return pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(ids, pa.list_(pa.int32()))], ["doc_id", "ids"])

    return map_arrow(id_text(docs, id_col, text_col), run, "doc_id long, ids array<int>")


def decode_documents(encoded: DataFrame, path: str, pattern: str) -> DataFrame:
    """(doc_id, decoded binary) from (doc_id, ids)."""

    def run(b: pa.RecordBatch) -> pa.RecordBatch:
        coder = load(path, pattern)
        raw = [coder.decode(x or []) for x in b.column("ids").to_pylist()]
        return pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(raw, pa.binary())], ["doc_id", "decoded"])

    return map_arrow(encoded.select("doc_id", "ids"), run, "doc_id long, decoded binary")


def round_trip_digests(docs: DataFrame, path: str, pattern: str) -> DataFrame:
    """Both directions in one pass, reduced to digests before anything leaves the worker."""

    def run(b: pa.RecordBatch) -> pa.RecordBatch:
        coder = load(path, pattern)
        counts, hashes, decoded = [], [], []
        for t in b.column("text"):
            ids = coder.encode(t.as_py())
            counts.append(len(ids))
            hashes.append(hashlib.sha256(" ".join(map(coder.decimal.__getitem__, ids)).encode()).hexdigest())
            decoded.append(hashlib.sha256(coder.decode(ids)).hexdigest())
        return pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(counts, pa.int64()), pa.array(hashes), pa.array(decoded)], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return map_arrow(id_text(docs), run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
