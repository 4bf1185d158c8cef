"""Cost-balanced packing of documents into fixed-length token sequences.

A document is its token ids and one end id. Full sequences are cut off its front; what is left joins
a buffer of at most `buffer_docs` remainders. A full buffer is packed: pieces in descending order of
length go to the sequence with the lowest estimated cost, linear plus quadratic attention cost, whose
free capacity takes them; a piece that no sequence can take whole is cut. The sequences of a buffer
hold exactly its tokens: all are full but the last few, whose lengths are powers of two, so that no
padding is needed. All of this happens where the rows are read: nothing is shuffled, a lost task is
repeated with the same result, and memory is bounded by the buffer.

Edge cases: a null text is an empty text, one piece with the end id only; a null doc_id stays null;
repeated rows are packed as often as they occur; an empty table gives no rows.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from conceptframe.functions.runtime import arrow_map
from conceptframe.llm.tokens import library_encoder

_AT_ONCE = 256
LINEAR_COST, QUADRATIC_COST = 1.0, 1.0 / 1024
PIECE_SCHEMA = (
    "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, "
    "sequence_tokens long, ids binary"
)


def attention_cost(length, linear: float = LINEAR_COST, quadratic: float = QUADRATIC_COST):
    """Estimated cost of attending within a piece of that many tokens."""
    return linear * length + quadratic * length * length


def sequence_lengths(tokens: int, capacity: int) -> list[int]:
    """Full sequences, then powers of two that hold the rest exactly, descending."""
    full, rest = divmod(tokens, capacity)
    return [capacity] * full + [1 << b for b in range(rest.bit_length() - 1, -1, -1) if rest >> b & 1]


def balance(lengths: list[int], capacity: int, linear: float = LINEAR_COST, quadratic: float = QUADRATIC_COST):
    """-> (sequence lengths, [(piece, start in piece, length, sequence, offset)]) for one buffer."""
    sizes = np.array(sequence_lengths(sum(lengths), capacity), np.int64)
    free, cost, placed = sizes.copy(), np.zeros(len(sizes)), []
    todo = sorted(((n, i, 0) for i, n in enumerate(lengths) if n), key=lambda x: (-x[0], x[1]))
    for n, i, at in todo:
        while n:
            fits = free >= n
            open_ = fits if fits.any() else free > 0
            s = int(np.argmin(np.where(open_, cost, np.inf)))
            take = int(min(n, free[s]))
            placed.append((i, at, take, s, int(sizes[s] - free[s])))
            free[s] -= take
            cost[s] += attention_cost(take, linear, quadratic)
            n, at = n - take, at + take
    return sizes, placed


class _Packer:
    def __init__(self, capacity: int, buffer_docs: int, end_id: int, keep_ids: bool):
        self.capacity, self.buffer_docs, self.keep_ids = capacity, buffer_docs, keep_ids
        self.end = np.array([end_id], "<u4").tobytes()
        self.buffer: list[tuple[int | None, int, bytes, int]] = []  # id, first token, ids, tokens of the document
        self.sequence = TaskContext.get().partitionId() << 33
        self.out: list[tuple] = []

    def piece(self, doc_id, start, ids: bytes, total, sequence, offset, size):
        self.out.append((doc_id, start, len(ids) // 4, zlib.crc32(ids), total, sequence, offset, size, ids if self.keep_ids else None))

    def add(self, doc_id, ids: bytes) -> None:
        ids += self.end
        total, width = len(ids) // 4, 4 * self.capacity
        whole = total // self.capacity
        for k in range(whole):
            self.piece(doc_id, k * self.capacity, ids[k * width : (k + 1) * width], total, self.sequence, 0, self.capacity)
            self.sequence += 1
        if len(ids) > whole * width:
            self.buffer.append((doc_id, whole * self.capacity, ids[whole * width :], total))
        if len(self.buffer) >= self.buffer_docs:
            self.flush()

    def flush(self) -> None:
        sizes, placed = balance([len(x[2]) // 4 for x in self.buffer], self.capacity)
        for i, at, take, s, offset in placed:
            doc_id, first, ids, total = self.buffer[i]
            self.piece(doc_id, first + at, ids[4 * at : 4 * (at + take)], total, self.sequence + s, offset, int(sizes[s]))
        self.sequence += len(sizes)
        self.buffer.clear()

    def batch(self, schema: pa.Schema):
        rows, self.out = self.out, []
        columns = zip(*rows) if rows else [[]] * len(schema)
        return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(map(list, columns), schema)], schema=schema)


_ARROW = pa.schema([(n, pa.int64()) for n in ("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", "sequence_tokens")] + [("ids", pa.binary())])


def pack(docs: DataFrame, ranks_path: str, pattern: str, capacity: int = 1024, buffer_docs: int = 2048, end_id: int = 0, keep_ids: bool = True) -> DataFrame:
    """docs(doc_id, text) -> one row per piece with its ids, its place in its document and in its sequence."""
    if capacity & (capacity - 1):
        raise ValueError("capacity must be a power of two")

    def run(batches):
        encoder, packer = library_encoder(ranks_path, pattern), _Packer(capacity, buffer_docs, end_id, keep_ids)
        for batch in batches:
            for at in range(0, batch.num_rows, _AT_ONCE):
                some = batch.slice(at, _AT_ONCE)
                for doc_id, ids in zip(some.column(0).to_pylist(), encoder.batch([t or "" for t in some.column(1).to_pylist()])):
                    packer.add(doc_id, ids)
                if len(packer.out) >= 1024:
                    yield packer.batch(_ARROW)
        packer.flush()
        yield packer.batch(_ARROW)
        encoder.memo.clear()

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).transform(arrow_map, run, PIECE_SCHEMA)
