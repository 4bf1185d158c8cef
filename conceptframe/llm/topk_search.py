"""Exact top-k search by integer inner product, by MaxScore.

A component is a term, and floor(scale * x) its weight. Vectors are gathered into shards, which hold
a dimension-major matrix of integer weights (the postings) and each term's largest and smallest
weight. For a query, a term's score bound is what it can add at most in the shard. Terms are taken
in descending order of bound. The essential terms are the shortest run of them after which the bounds
of all others together stay below the k-th best score known: a vector that only the others speak for
can't compete. Essential postings are traversed for all vectors of the shard; the others are probed, a
few at a time, only for vectors that can still reach that score, which rises as full scores become
known and is handed on to the next shard that the task meets. Shards and blocks of queries are bounded in rows
and bytes and hold the narrowest integers that do. A task reads some shards and some blocks, none of which are copied for
others or sent to the driver, and hands over the k best of each query once, when it has met all of its shards.

Ties go to the smaller id. Vectors that are null, empty, or hold a null or non-finite component take no
part; others meet those of their own length only. Rows with one vec_id are one query; rows with the
query's own vec_id are no candidates of it. Empty input gives no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from conceptframe.functions.runtime import arrow_map, materialize

SHARD, BLOCK, STEP = 8192, 1024, 8
#: Bytes of weights gathered at once, as 64-bit integers, and of the query blocks that a task holds against its shards.
GATHERED, HELD = 8 << 20, 16 << 20


def weights(vectors: DataFrame, vector: str = "embedding", scale: int = 256) -> DataFrame:
    """vec_id, w array<long> of the rows that take part."""
    ok = F.col("vec_id").isNotNull() & (F.size(vector) > 0) & F.forall(vector, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))
    return vectors.where(F.coalesce(ok, F.lit(False))).select(F.col("vec_id").cast("long").alias("vec_id"), F.transform(vector, lambda x: F.floor(F.lit(scale) * x.cast("double"))).alias("w"))


def _narrow(w: np.ndarray) -> bytes:
    """Integers in the narrowest of three widths, which follows from the number of bytes."""
    most = max(int(w.max()), -1 - int(w.min()))
    return w.astype("<i2" if most < 1 << 15 else "<i4" if most < 1 << 31 else "<i8").tobytes()


def _widened(ids: bytes, w: bytes, width: int) -> tuple[np.ndarray, np.ndarray]:
    ids = np.frombuffer(ids, "<i8")
    return ids, np.frombuffer(w, f"<i{len(w) // (len(ids) * width)}").reshape(-1, width).astype(np.int64)


def _gather(size: int, most: int = GATHERED):
    """mapInArrow body: runs of up to `size` rows with vectors of one length as one row, `most` bytes of weights
    together, or a single vector if it takes more."""

    def run(batches):
        held: dict[int, tuple[list, list]] = {}
        total = 0

        def pack(width):
            ids, rows = held.pop(width)
            return pa.RecordBatch.from_arrays([pa.array([width], pa.int32()), pa.array([np.array(ids, "<i8").tobytes()]), pa.array([_narrow(np.array(rows))])], ["width", "ids", "w"])

        for batch in batches:
            for vec_id, w in zip(batch.column(0).to_pylist(), batch.column(1)):
                w = w.values.to_numpy()
                if held and total + w.nbytes > most:
                    # the largest run leaves first, so that few lengths or many give full rows
                    width = max(held, key=lambda x: x * len(held[x][0]))
                    total -= 8 * width * len(held[width][0])
                    yield pack(width)
                ids, rows = held.setdefault(len(w), ([], []))
                ids.append(vec_id)
                rows.append(w)
                total += w.nbytes
                if len(ids) == size:
                    total -= len(ids) * w.nbytes
                    yield pack(len(w))
        for width in list(held):
            yield pack(width)

    return run


_PACKED = "width int, ids binary, w binary"


class Shard:
    def __init__(self, ids: np.ndarray, w: np.ndarray):
        """w: vectors x terms, integers; kept as doubles while every score stays below 2**53."""
        self.ids = ids
        self.small = bool(len(w)) and float(np.abs(w).max()) < 2**22
        self.postings = np.ascontiguousarray(w.T, np.float64 if self.small else np.int64)
        self.most, self.least = w.max(axis=0), w.min(axis=0)

    def top(self, own: int, q: np.ndarray, k: int, need: float = -np.inf, step: int = STEP) -> list[tuple[int, int]]:
        """The k best (score, id) of the shard for one query, of those that reach `need`, and how ties go."""
        kind = np.float64 if self.small and float(np.abs(q).max()) < 2**22 else np.int64
        postings, q = self.postings.astype(kind, copy=False), q.astype(kind)
        bound = np.maximum(q * self.most.astype(kind), q * self.least.astype(kind))
        order = np.argsort(-bound, kind="stable")
        rest = np.append(np.cumsum(bound[order][::-1])[::-1], kind(0))
        at = np.flatnonzero(self.ids != own)
        d = min(step, len(order))
        scores = q[order[:d]] @ postings[order[:d]][:, at]
        if len(at) > 4 * k:
            # full scores of the leaders after the first terms: the k-th of them is reached by k vectors
            lead = at[np.argpartition(-scores, 2 * k)[: 2 * k]]
            need = max(need, np.partition(q @ postings[:, lead], -k)[-k])
        essential = max(d, int(np.argmax(rest < need)) if rest[-1] < need else len(order))
        if essential > d:
            terms = order[d:essential]
            scores, d = scores + q[terms] @ postings[terms][:, at], essential
        while True:
            alive = scores + rest[d] >= need
            at, scores = at[alive], scores[alive]
            if d >= len(order) or not len(at):
                break
            terms = order[d : d + step]
            scores = scores + q[terms] @ postings[np.ix_(terms, at)]
            d += step
            if d < len(order) and len(at) > 4 * k:
                lead = np.argpartition(-scores, k)[:k]
                need = max(need, (q @ postings[:, at[lead]]).min())
            d = min(d, len(order))
        ids = self.ids[at]
        if len(ids) > k:
            floor = np.partition(scores, -k)[-k]
            ids, scores = ids[scores >= floor], scores[scores >= floor]
        best = np.lexsort((ids, -scores))[:k]
        return [(int(scores[i]), int(ids[i])) for i in best]


def _meet(k: int):
    """mapInArrow body over (shard, block) pairs: every query of a block against the shards, one after the other. The k
    best rows that the task has seen for a query bound what later shards must reach."""

    def run(batches):
        last, shard = None, None
        seen: dict[tuple[int, bytes], list[list[tuple[int, int]]]] = {}
        for batch in batches:
            for width, ids, w, q_ids, q_w in zip(*(c.to_pylist() for c in batch.columns)):
                if (ids, w) != last:
                    shard, last = Shard(*_widened(ids, w, width)), (ids, w)
                own, q = _widened(q_ids, q_w, width)
                known = seen.setdefault((width, q_ids), [[]] * len(own))
                for i, x in enumerate(q):
                    found = shard.top(int(own[i]), x, k, known[i][-1][0] if len(known[i]) == k else -np.inf)
                    if found:
                        known[i] = sorted(known[i] + found, key=lambda e: (-e[0], e[1]))[:k]
        for key in list(seen):
            rows = [(i, v, s) for i, best in zip(np.frombuffer(key[1], "<i8").tolist(), seen.pop(key)) for s, v in best]
            a, b, c = zip(*rows) if rows else ((), (), ())
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in (a, b, c)], ["query_id", "vec_id", "score"])

    return run


def search(vectors: DataFrame, is_query: Column, k: int = 5, vector: str = "embedding", scale: int = 256, shard: int = SHARD, block: int = BLOCK) -> DataFrame:
    """query_id, rank, vec_id, score: the k best rows of vectors for each of its rows where is_query holds."""
    rows = weights(vectors, vector, scale)
    asked = rows.where(is_query).dropDuplicates(["vec_id"])
    shards = materialize(rows.transform(arrow_map, _gather(shard), _PACKED), "shards")
    packed = materialize(asked.transform(arrow_map, _gather(block), _PACKED), "blocks")
    # a task holds all blocks of a part, so parts are bounded in bytes; each part meets the shards where they lie
    parts = max(1, -(-(packed.agg(F.sum(F.octet_length("ids").cast("long") + F.octet_length("w"))).first()[0] or 0) // HELD))
    blocks = packed.repartition(parts).select("width", F.col("ids").alias("q_ids"), F.col("w").alias("q_w"))
    # a row here is a whole shard or block, so this nested loop has shards x blocks rows
    met = shards.join(blocks.hint("shuffle_replicate_nl"), "width")
    found = met.select("width", "ids", "w", "q_ids", "q_w").transform(arrow_map, _meet(k), "query_id long, vec_id long, score long")
    best = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
