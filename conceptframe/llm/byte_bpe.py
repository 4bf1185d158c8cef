"""Byte-level BPE in two tiers, and decoding.

Tier 1 asks whether a whole pre-token is in the vocabulary: a minimal perfect hash (two-level hash
and displace) gives the only slot at which it can stand, and one comparison decides. Tier 2 encodes
the others: their bytes form a linked list, a heap holds the ranks of adjacent pairs, and the lowest
valid pair is merged until none is left. Ids of chunks already seen in a Python worker are kept in a
bounded memo, which changes no result.

Edge cases: a null text is an empty text (no ids); any string, control characters and lone
characters included, decodes to its own UTF-8 bytes; repeated rows give repeated results.
"""

from __future__ import annotations

import functools
import hashlib
import struct
from heapq import heapify, heappop, heappush

import numpy as np
import pyarrow as pa
import regex
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from conceptframe.functions.runtime import arrow_map
from conceptframe.llm.tokens import ChunkMemo, read_ranks

_LOW = (1 << 32) - 1


class PerfectHash:
    """Minimal perfect hash of a fixed set of byte strings: n keys, n slots, one entry per bucket.

    An entry is the seed that sends all keys of its bucket to free slots, or, for a bucket of one
    key, the free slot itself, marked by a negative sign."""

    def __init__(self, keys: list[bytes], per_bucket: int = 2):
        self.slots = n = len(keys)
        self.buckets = max(1, n // per_bucket)
        groups: dict[int, list[int]] = {}
        for k in keys:
            h = xxhash.xxh3_64_intdigest(k)
            groups.setdefault((h & _LOW) % self.buckets, []).append(h >> 32)
        self.entry, taken, lone = [0] * self.buckets, bytearray(n), []
        for b, hashes in sorted(groups.items(), key=lambda x: (-len(x[1]), x[0])):
            if len(hashes) == 1:
                lone.append(b)
                continue
            for seed in range(1, 1 << 24):
                at = {self._mix(x, seed) for x in hashes}
                if len(at) == len(hashes) and not any(taken[i] for i in at):
                    break
            else:
                raise ValueError("keys repeat or share a hash")
            self.entry[b] = seed
            for i in at:
                taken[i] = 1
        free = (i for i in range(n) if not taken[i])
        for b in lone:
            self.entry[b] = -1 - next(free)

    def _mix(self, x: int, seed: int) -> int:
        x = (x ^ seed * 0x9E3779B1 & _LOW) * 0x85EBCA6B & _LOW
        return ((x ^ x >> 15) * 0xC2B2AE35 & _LOW) % self.slots

    def slot(self, key: bytes) -> int:
        h = xxhash.xxh3_64_intdigest(key)
        entry = self.entry[(h & _LOW) % self.buckets]
        return -1 - entry if entry < 0 else self._mix(h >> 32, entry)


class TwoTierBpe:
    def __init__(self, ranks: dict[bytes, int], pattern: str):
        self.split = regex.compile(pattern).findall
        tokens = list(ranks)
        self.hash = PerfectHash(tokens)
        self.at: list[tuple[bytes, int]] = [(b"", -1)] * len(tokens)
        for token in tokens:
            self.at[self.hash.slot(token)] = (token, ranks[token])
        self.bytes_of = {rank: token for token, rank in ranks.items()}
        self.byte = [ranks[bytes([b])] for b in range(256)]
        #: rank of the merged token by left id << 32 | right id, for every two tokens that make a token
        self.pairs = {
            ranks[t[:i]] << 32 | ranks[t[i:]]: rank for t, rank in ranks.items() for i in range(1, len(t)) if t[:i] in ranks and t[i:] in ranks
        }

    def merge(self, piece: bytes) -> list[int]:
        """Tier 2. A heap entry is rank and left position; it is stale if that pair is no more."""
        ids, rank_of, n = list(map(self.byte.__getitem__, piece)), self.pairs.get, len(piece)
        heap = [r << 32 | i for i, r in enumerate(map(rank_of, [a << 32 | b for a, b in zip(ids, ids[1:])])) if r is not None]
        if not heap:
            return ids
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        heapify(heap)
        while heap:
            top = heappop(heap)
            i = top & _LOW
            left, j = ids[i], after[i]
            if left is None or j == n or rank_of(left << 32 | ids[j]) != top >> 32:
                continue
            ids[i] = merged = top >> 32
            ids[j] = None
            j = after[i] = after[j]
            if j < n:
                before[j] = i
                r = rank_of(merged << 32 | ids[j])
                if r is not None:
                    heappush(heap, r << 32 | i)
            h = before[i]
            if h >= 0:
                r = rank_of(ids[h] << 32 | merged)
                if r is not None:
                    heappush(heap, r << 32 | h)
        return [x for x in ids if x is not None]

    def pre_token(self, piece: bytes) -> list[int]:
        token, rank = self.at[self.hash.slot(piece)]
        return [rank] if token == piece else self.merge(piece)

    def encode(self, text: str) -> list[int]:
        ids: list[int] = []
        for piece in self.split(text):
            ids += self.pre_token(piece.encode("utf-8", "surrogatepass"))
        return ids

    def decode(self, ids) -> bytes:
        return b"".join(map(self.bytes_of.__getitem__, ids))


class MemoCoder:
    """Text -> ids as uint32 bytes, each distinct pre-token through the two tiers once while remembered."""

    def __init__(self, bpe: TwoTierBpe, bound: int = 1_000_000):
        self.split, self.memo = bpe.split, PieceMemo(bpe.pre_token, bound)

    def __call__(self, text: str) -> bytes:
        return b"".join(map(self.memo.__getitem__, self.split(text)))


class PieceMemo(ChunkMemo):
    def __missing__(self, piece: str) -> bytes:
        if len(self) >= self.bound:
            self.clear()
        ids = self[piece] = _words(*self.encode(piece.encode("utf-8", "surrogatepass")))
        return ids


def _words(*ids: int) -> bytes:
    return struct.pack(f"<{len(ids)}I", *ids)


@functools.lru_cache(maxsize=2)
def _coder(path: str, pattern: str) -> tuple[TwoTierBpe, MemoCoder, list[str]]:
    bpe = TwoTierBpe(read_ranks(path), pattern)
    return bpe, MemoCoder(bpe), [str(i) for i in range(max(bpe.bytes_of) + 1)]


def encode(docs: DataFrame, ranks_path: str, pattern: str) -> DataFrame:
    """docs(doc_id, text) -> doc_id, ids array<int>."""

    def run(batches):
        _, coder, _ = _coder(ranks_path, pattern)
        for batch in batches:
            ids = [np.frombuffer(coder(t.as_py() or ""), "<u4").astype(np.int32) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(ids, pa.list_(pa.int32()))], ["doc_id", "ids"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).transform(arrow_map, run, "doc_id long, ids array<int>")


def decode(encoded: DataFrame, ranks_path: str, pattern: str) -> DataFrame:
    """(doc_id, ids) -> doc_id, bytes."""

    def run(batches):
        bpe, _, _ = _coder(ranks_path, pattern)
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([bpe.decode(x.as_py() or []) for x in batch.column(1)], pa.binary())], ["doc_id", "bytes"])

    return encoded.select("doc_id", "ids").transform(arrow_map, run, "doc_id long, bytes binary")


def digest(docs: DataFrame, ranks_path: str, pattern: str) -> DataFrame:
    """Encode and decode in one pass; counts and digests instead of the ids themselves."""

    def run(batches):
        bpe, coder, names = _coder(ranks_path, pattern)
        for batch in batches:
            rows = []
            for text in batch.column(1):
                ids = np.frombuffer(coder(text.as_py() or ""), "<u4").tolist()
                said = " ".join(map(names.__getitem__, ids)).encode()
                rows.append((len(ids), hashlib.sha256(said).hexdigest(), hashlib.sha256(bpe.decode(ids)).hexdigest()))
            n, a, b = zip(*rows) if rows else ([], [], [])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(a, pa.string()), pa.array(b, pa.string())], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).transform(arrow_map, run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
