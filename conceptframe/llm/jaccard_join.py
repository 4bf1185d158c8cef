"""Exact set-similarity join on word shingles by partition-and-enumerate signatures.

Sets are cut into size bands so wide that two similar sets lie in one band or in neighbours. For each
pair of neighbours the largest symmetric difference of a similar pair is a number k that follows from
the sizes. The shingle domain is hashed into n1 parts, each of them into n2 smaller ones. Of the n1
parts at least spare + 1 hold at most k2 differences of a similar pair, and in such a part the pair
agrees wholly on some n2 - k2 of the smaller ones: every subset of that many, of every part, gives one
signature, the hash of what the set has in it. (n1, n2, k2) follow from the band: the fewest signatures,
weighed by how often two sets agree by chance. Subsets in which a set has nothing say nothing and are
left out; a set that has such subsets in more than `spare` parts keeps them, so that no pair is missed.

Documents with the same words form one class; only classes get signatures. A task sorts the signatures
of many classes at once: members of one bucket in it meet the smallest of them, and only that one
travels, so a signature that very many sets share is one entry a run. What travels is packed: sorted
signatures as differences, the classes beside them, cut into blocks of the signature space. In each
block the smallest member of a bucket, the pivot, meets the others. Such a candidate that a parity
sketch of the sets doesn't rule out is verified on the texts themselves, and links join components.
Only buckets that still hold several components go on:
their members are compared by sketches: for pairs that would join all components that may be joined,
then, where some of these fail, by longer sketches for the same, and at last for all pairs of
components that are still apart; the pairs found are verified on the texts as well. Two sets agree in
many buckets, so buckets of one pivot lie in one place, to which a sketch travels once; the large ones
of a pivot are taken as one, to which it travels once too, and compared block against block. Each round
starts from the buckets that the last one left open.

Edge cases: null or wordless texts have no shingles, are their own component and link with nothing;
rows that share a doc_id count as one document; a null doc_id has a null component; fewer than
`width` words are one shingle.
"""

from __future__ import annotations

import functools
import itertools
import math
import re

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from conceptframe.functions.runtime import arrow_map, broadcast_if_small, discard, is_small, materialize, release
from conceptframe.llm.common import ROW, carry, uncarry
from conceptframe.plans.components import connected_components

_WORDS = re.compile(rb"[^ \t-\r]+")
_M1, _M2, _M3 = (np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xBF58476D1CE4E5B9, 0x94D049BB133111EB))
#: What a chance agreement of two sets costs, in signatures: it weighs selectivity against their number.
CHANCE = 50
#: Signatures sorted at once by a task, and those of one block of the signature space.
RUN, IN_BLOCK = 500_000, 1_000_000
#: Rows that a task hands over at once.
_AT_ONCE = 1 << 14
#: Sketch bits a hash where a bucket stays unsettled. Few hashes then share a bit, so hardly any pair
#: but those right at the threshold passes the sketches and fails on the texts.
LONG = 2


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ x >> np.uint64(30)) * _M2
    x = (x ^ x >> np.uint64(27)) * _M3
    return x ^ x >> np.uint64(31)


def words_of(text: str | None) -> list[bytes]:
    """Words with A-Z lower-cased, as UTF-8."""
    return _WORDS.findall(text.encode("utf-8", "surrogatepass").lower()) if text else []


def shingles(words: list[bytes], width: int) -> set[tuple[bytes, ...]]:
    if not words:
        return set()
    return set(zip(*(words[i:] for i in range(width)))) if len(words) >= width else {tuple(words)}


def shingle_hashes(words: list[bytes], width: int) -> np.ndarray:
    """Distinct 64-bit hashes of the shingles, ascending."""
    n = len(words)
    if not n:
        return np.zeros(0, np.uint64)
    h = np.fromiter(map(xxhash.xxh3_64_intdigest, words), np.uint64, n)
    span = min(width, n)
    out = np.full(n - span + 1, span, np.uint64)
    for k in range(span):
        out = _mix(out * _M1 + h[k : n - span + 1 + k])
    out.sort()
    return out[np.append(True, out[1:] != out[:-1])]


@functools.lru_cache(maxsize=1 << 16)
def band(size: int, percent: int) -> tuple[int, int, int]:
    """(index, upper end, upper end of the next band) of the size band that holds `size`."""
    i, low = 0, 1
    while True:
        high = low * 100 // percent
        if size <= high:
            return i, high, (high + 1) * 100 // percent
        i, low = i + 1, high + 1


@functools.lru_cache(maxsize=1 << 16)
def band_start(index: int, percent: int) -> int:
    """Least size of a band; 1 below the first."""
    low = 1
    for _ in range(index):
        low = low * 100 // percent + 1
    return low


def difference_bound(size: int, percent: int) -> int:
    """Largest symmetric difference of two sets of at most that size with that similarity."""
    return 2 * size * (100 - percent) // (100 + percent)


@functools.lru_cache(maxsize=1 << 16)
def scheme(low: int, high: int, percent: int) -> tuple[int, int, int, int]:
    """(n1, n2, k2, spare) for pairs of sets of low to high members.

    At most k // (k2 + 1) parts hold more than k2 differences, so spare + 1 parts of n1 are left. A set of
    `low` members has about n1 * weak parts with an empty subset; spare is that and three deviations more."""
    k, best = difference_bound(high, percent), None
    for k2 in range(min(k, 1), min(k, 3) + 1):
        for n2 in range(k2 + 1, k2 + 5) if k2 else (1,):
            ways, least = math.comb(n2, k2), k // (k2 + 1) + 1
            seen = low * (n2 - k2) / n2 / least
            weak = least * min(1.0, ways * math.exp(-seen))
            spare = math.ceil(weak + 3 * math.sqrt(weak)) if weak > 0.01 else 0
            spare = min(spare, least)
            n1 = least + spare
            seen = low * (n2 - k2) / n2 / n1
            cost = n1 * ways * (1 + CHANCE * math.exp(-seen))
            if best is None or cost < best[0]:
                best = (cost, (n1, n2, k2, spare))
    return best[1]


@functools.lru_cache(maxsize=64)
def _left_out(n2: int, k2: int) -> np.ndarray:
    return np.array(list(itertools.combinations(range(n2), k2)), np.int64).reshape(math.comb(n2, k2), k2)


def signatures(hashes: np.ndarray, percent: int) -> np.ndarray:
    """Signatures of a set, for its band with the band below and with the band above."""
    i, high, above = band(len(hashes), percent)
    out, mixed = [], _mix(hashes)
    for group, limit in ((i, high), (i + 1, above)):
        low = band_start(group - 1, percent)
        n1, n2, k2, spare = scheme(low, limit, percent)
        parts = n1 * n2
        part = ((hashes >> np.uint64(32)) * np.uint64(parts) >> np.uint64(32)).astype(np.int64)
        # hashes ascend, and so do their parts
        start = np.flatnonzero(np.diff(part, prepend=-1))
        sums, sizes = np.zeros(parts, np.uint64), np.zeros(parts, np.int64)
        sums[part[start]] = np.add.reduceat(mixed, start)
        sizes[part[start]] = np.diff(start, append=len(part))
        sums, sizes = sums.reshape(n1, n2), sizes.reshape(n1, n2)
        gone = _left_out(n2, k2)
        held = sizes.sum(axis=1)[:, None] - sizes[:, gone].sum(axis=2)
        sums = sums.sum(axis=1, dtype=np.uint64)[:, None] - sums[:, gone].sum(axis=2, dtype=np.uint64)
        place = np.arange(held.size, dtype=np.uint64)
        sums = _mix(sums.ravel() * _M1 + _mix(place + np.uint64(group << 32)))
        empty = held == 0
        out.append(sums if empty.any(axis=1).sum() > spare else sums[~empty.ravel()])
    return np.concatenate(out)


def parity_sketch(hashes: np.ndarray, per_hash: int = 1) -> bytes:
    """Parities of the numbers of hashes that fall on each of at least per_hash times as many bits.

    Two such sketches, the longer folded to the length of the shorter, differ in no more bits than
    their sets in members, so a larger difference proves that a pair isn't similar."""
    bits = 1 << max(8, (per_hash * len(hashes) - 1).bit_length())
    return np.packbits(np.bincount((_mix(hashes) & np.uint64(bits - 1)).astype(np.int64), minlength=bits) & 1, bitorder="little").tobytes()


def folded(sketch: bytes, size: int) -> np.ndarray:
    out = np.frombuffer(sketch, np.uint64)
    while len(out) * 8 > size:
        out = out[: len(out) // 2] ^ out[len(out) // 2 :]
    return out


def _digest(words: list[bytes]) -> tuple[int, int]:
    """Hash of words in their order."""
    return tuple(np.frombuffer(xxhash.xxh3_128_digest(b" ".join(words)), "<i8").tolist())


def worded(docs: DataFrame, width: int) -> DataFrame:
    """docs(doc_id, text) -> doc_id, n_words, k1, k2 (_digest, null without words), n_alone (set size where
    the id is null: such rows take no further part)."""

    def run(batches):
        for batch in batches:
            n, keys, alone = [], [], []
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1)):
                words = words_of(text.as_py())
                n.append(len(words))
                keys.append(_digest(words) if words else (None, None))
                alone.append(len(shingle_hashes(words, width)) if doc_id is None else None)
            k1, k2 = zip(*keys) if keys else ((), ())
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(x, pa.int64()) for x in (n, k1, k2, alone))], ["doc_id", "n_words", "k1", "k2", "n_alone"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).transform(arrow_map, run, "doc_id long, n_words long, k1 long, k2 long, n_alone long")


def _planes(values: np.ndarray, width: int) -> bytes:
    """The low bytes of every value, then the next ones, and so on: planes of like bytes compress."""
    return np.ascontiguousarray(values.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :width].T).tobytes()


def _unplaned(raw: memoryview, n: int, width: int) -> np.ndarray:
    out = np.zeros((n, 8), np.uint8)
    out[:, :width] = np.frombuffer(raw, np.uint8).reshape(width, n).T
    return out.reshape(-1).view("<u8")


def tail_bits(block_bits: int) -> int:
    """Bits of a signature beyond those of its block: of the million or two in a block hardly any agree by chance."""
    return min(36, 64 - block_bits)


def pack_entries(tails: np.ndarray, reps: np.ndarray) -> bytes:
    """Ascending tails of signatures of one block, with a class each, compressed."""
    return pa.compress(_planes(np.diff(tails, prepend=np.uint64(0)), 6) + _planes(reps.view(np.uint64), 8), codec="zstd", asbytes=True)


def unpack_entries(packed: bytes, n: int) -> tuple[np.ndarray, np.ndarray]:
    raw = memoryview(pa.decompress(packed, n * 14, codec="zstd", asbytes=True))
    return np.cumsum(_unplaned(raw[: n * 6], n, 6), dtype=np.uint64), _unplaned(raw[n * 6 :], n, 8).view(np.int64)


def bucketed(sigs: np.ndarray, reps: np.ndarray):
    """Entries sorted by (sig, rep), each once -> sigs, reps, start of every bucket."""
    order = np.lexsort((reps, sigs))
    sigs, reps = sigs[order], reps[order]
    once = np.append(True, (sigs[1:] != sigs[:-1]) | (reps[1:] != reps[:-1]))[: len(sigs)]
    sigs, reps = sigs[once], reps[once]
    return sigs, reps, np.flatnonzero(np.append(True, sigs[1:] != sigs[:-1])[: len(sigs)])


def met(sigs: np.ndarray, reps: np.ndarray, start: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(sig, rep, pivot) of the members, pivots included, of buckets of more than one."""
    size = np.diff(start, append=len(sigs))
    many = np.repeat(size > 1, size)
    return sigs[many], reps[many], np.repeat(reps[start], size)[many]


_DESCRIBED = "rep long, k1 long, k2 long, n long, sketch binary, sig long, pivot long, block long, entries int, packed binary"
_NAMES = [c.split()[0] for c in _DESCRIBED.split(", ")]
_KINDS = dict(zip(_NAMES, [pa.int64()] * 4 + [pa.binary()] + [pa.int64()] * 3 + [pa.int32(), pa.binary()]))


def _rows(count: int, **columns) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(columns[c], _KINDS[c]) if c in columns else pa.nulls(count, _KINDS[c]) for c in _NAMES], _NAMES)


def described(docs: DataFrame, width: int, percent: int, block_bits: int) -> DataFrame:
    """docs(rep, text) -> rows of three kinds: a set (rep, its _digest, n, sketch); a member (sig, rep, pivot) of a bucket
    within one run; a run's entries of one block (block, entries, packed), the smallest of each bucket."""
    tail = tail_bits(block_bits)
    spare_bits, mask = np.uint64(64 - block_bits - tail), np.uint64((1 << tail) - 1)

    def run(batches):
        sigs, reps, held = [], [], 0

        def flush():
            s, r, start = bucketed(np.concatenate(sigs), np.concatenate(reps))
            sigs.clear()
            reps.clear()
            a, b, c = met(s, r, start)
            for at in range(0, len(a), _AT_ONCE):
                piece = slice(at, at + _AT_ONCE)
                yield _rows(len(a[piece]), sig=a[piece].view(np.int64), rep=b[piece], pivot=c[piece])
            s, r = s[start], r[start]
            cuts = np.searchsorted(s, np.arange(1 << block_bits, dtype=np.uint64) << np.uint64(tail)).tolist() + [len(s)]
            full = [(k, x, y) for k, (x, y) in enumerate(itertools.pairwise(cuts)) if x < y]
            for at in range(0, len(full), 64):
                some = full[at : at + 64]
                yield _rows(len(some), block=[k for k, _, _ in some], entries=[y - x for _, x, y in some], packed=[pack_entries(s[x:y] & mask, r[x:y]) for _, x, y in some])

        for batch in batches:
            ids, keys, sizes, sketches = [], [], [], []
            for rep, text in zip(batch.column(0).to_pylist(), batch.column(1)):
                words = words_of(text.as_py())
                h = shingle_hashes(words, width)
                if not len(h):
                    continue
                ids.append(rep)
                keys.append(_digest(words))
                sizes.append(len(h))
                sketches.append(parity_sketch(h))
                own = signatures(h, percent) >> spare_bits
                sigs.append(own)
                reps.append(np.full(len(own), rep, np.int64))
                held += len(own)
                if held >= RUN:
                    yield from flush()
                    held = 0
            k1, k2 = zip(*keys) if keys else ((), ())
            yield _rows(len(ids), rep=ids, k1=k1, k2=k2, n=sizes, sketch=sketches)
        if sigs:
            yield from flush()

    return docs.select("rep", "text").transform(arrow_map, run, _DESCRIBED)


def _met_in_blocks(rows: DataFrame, block_bits: int) -> DataFrame:
    """described rows -> its sets and members as they are, and members of buckets that lie in several runs in place of
    entries. Entries pass through one shuffle and are written nowhere else."""
    tail = np.uint64(tail_bits(block_bits))

    def run(batches):
        held, at = [], None

        def flush():
            sigs, reps = (np.concatenate(x) for x in zip(*held))
            held.clear()
            a, b, c = met(*bucketed(sigs | (np.uint64(at) << tail), reps))
            for k in range(0, len(a), _AT_ONCE):
                piece = slice(k, k + _AT_ONCE)
                yield _rows(len(a[piece]), sig=a[piece].view(np.int64), rep=b[piece], pivot=c[piece])

        for batch in batches:
            entry = batch.column(7).is_valid()
            plain = batch.filter(batch.column(7).is_null())
            if plain.num_rows:
                yield plain
            batch = batch.filter(entry)
            for block, n, packed in zip(batch.column(7).to_pylist(), batch.column(8).to_pylist(), batch.column(9)):
                if block != at and held:
                    yield from flush()
                at = block
                held.append(unpack_entries(packed.as_py(), n))
        if held:
            yield from flush()

    parts = 1 << block_bits
    place = F.coalesce("block", F.pmod(F.xxhash64("rep"), F.lit(parts)))
    return rows.withColumn("place", place).repartition(parts, "place").sortWithinPartitions("block").drop("place").transform(arrow_map, run, _DESCRIBED)


def _verify(pairs: DataFrame, docs: DataFrame, width: int, percent: int) -> DataFrame:
    """The pairs(a, b) of document ids whose texts are similar."""
    pairs = materialize(pairs, "candidates")
    # each side moves only the texts of its own
    firsts = broadcast_if_small(materialize(pairs.select("a").distinct(), "firsts"), 1_000_000)
    texts = docs.select(F.col("doc_id").cast("long").alias("id"), F.col("text").cast("string").alias("text"))
    text_a = texts.select(F.col("id").alias("a"), F.col("text").alias("text_a")).join(firsts, "a", "left_semi")
    text_b = texts.select(F.col("id").alias("b"), F.col("text").alias("text_b"))
    few = is_small(pairs, 1_000_000)
    if not few:
        text_b = text_b.join(materialize(pairs.select("b").distinct(), "seconds"), "b", "left_semi")
    both = text_b.join(F.broadcast(pairs) if few else pairs.hint("merge"), "b").join(text_a, "a")

    def run(batches):
        @functools.lru_cache(maxsize=4)
        def known(text):
            return shingles(words_of(text), width)

        for batch in batches:
            ok = []
            for left, right in zip(batch.column(2), batch.column(3)):
                x, y = known(left.as_py()), shingles(words_of(right.as_py()), width)
                common = len(x & y)
                ok.append(100 * common >= percent * (len(x) + len(y) - common) and common > 0)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], ["a", "b"]).filter(pa.array(ok, pa.bool_()))

    return both.select("a", "b", "text_a", "text_b").transform(arrow_map, run, "a long, b long")


def _near(a: str, b: str, percent: int):
    return F.least(a, b) * 100 >= F.greatest(a, b) * percent


def _possible(pairs: DataFrame, sketches: DataFrame, percent: int) -> DataFrame:
    """The pairs(a, b) whose sketches don't rule them out."""
    left, right = (sketches.select(F.col("rep").alias(x), F.col("n").alias(f"n_{x}"), F.col("sketch").alias(f"s_{x}")) for x in "ab")

    def run(batches):
        for batch in batches:
            rows = zip(*(batch.column(k).to_pylist() for k in range(2, 6)))
            ok = []
            for n, x, m, y in rows:
                size = min(len(x), len(y))
                ok.append(int(np.bitwise_count(folded(x, size) ^ folded(y, size)).sum()) * (100 + percent) <= (n + m) * (100 - percent))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], ["a", "b"]).filter(pa.array(ok, pa.bool_()))

    return pairs.join(left, "a").join(right, "b").select("a", "b", "n_a", "s_a", "n_b", "s_b").transform(arrow_map, run, "a long, b long")


def _long_sketches(docs: DataFrame, members: DataFrame, width: int) -> DataFrame:
    """rep, n and a LONG sketch of each member, from the texts again."""
    wanted = broadcast_if_small(materialize(members.select("rep").distinct(), "wanted"), 1_000_000)
    texts = docs.select(F.col("doc_id").cast("long").alias("rep"), F.col("text").cast("string").alias("text")).join(wanted, "rep", "left_semi")

    def run(batches):
        for batch in batches:
            sets = [shingle_hashes(words_of(t.as_py()), width) for t in batch.column(1)]
            sketch = [parity_sketch(h, LONG) if len(h) else None for h in sets]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(list(map(len, sets)), pa.int64()), pa.array(sketch, pa.binary())], ["rep", "n", "sketch"])

    return texts.transform(arrow_map, run, "rep long, n long, sketch binary").where("n > 0").distinct()


BLOCK = 512
#: Buckets of more members have places apart, so that one pivot's place stays small: in each of these the buckets of
#: a pivot begin within so many members.
OWN_PLACE, IN_PLACE = 64, 1 << 14


def block_pairs(left: list[dict], right: list[dict], percent: int, forest: bool) -> list[tuple[int, int]]:
    """Pairs of rows (id, c, n, sketch) of different components c that sketches don't rule out; with
    `forest`, only as many of them as join what all of them would join."""
    parent: dict[int, int] = {}

    def top(v: int) -> int:
        while parent.setdefault(v, v) != v:
            parent[v] = v = parent[parent[v]]
        return v

    levels: dict[int, list[dict]] = {}
    for row in right:
        levels.setdefault(len(row["sketch"]), []).append(row)
    out = []
    for size, rows in levels.items():
        ids, cs, ns = (np.array([r[k] for r in rows], np.int64) for k in ("id", "c", "n"))
        stacks: dict[int, np.ndarray] = {}
        for x in left:
            least = min(size, len(x["sketch"]))
            if least not in stacks:
                stacks[least] = np.stack([folded(r["sketch"], least) for r in rows])
            apart = np.bitwise_count(stacks[least] ^ folded(x["sketch"], least)).sum(axis=1, dtype=np.int64)
            ok = (apart * (100 + percent) <= (ns + x["n"]) * (100 - percent)) & (cs != x["c"])
            ok &= np.minimum(ns, x["n"]) * 100 >= np.maximum(ns, x["n"]) * percent
            for k in np.flatnonzero(ok).tolist():
                y, c = int(ids[k]), int(cs[k])
                if forest:
                    u, v = top(x["c"]), top(c)
                    if u == v:
                        continue
                    parent[max(u, v)] = min(u, v)
                out.append((min(x["id"], y), max(x["id"], y)))
    return out


def _unsettled(members: DataFrame, found: DataFrame) -> DataFrame:
    """Members (sig, rep, c, size, pivot) of the buckets that hold several components; buckets with the same
    members count once. members(sig, rep) may repeat rows."""
    rows = members.join(found.withColumnRenamed("node", "rep"), "rep", "left").select("sig", "rep", F.coalesce("component", "rep").alias("c"))
    split = materialize(rows.groupBy("sig").agg(F.min("c").alias("c1"), F.max("c").alias("c2")).where("c1 <> c2").select("sig"), "split")
    rows = materialize(rows.join(broadcast_if_small(split, 1_000_000), "sig", "left_semi").distinct(), "unsettled")
    marks = rows.groupBy("sig").agg(F.count("*").alias("size"), F.min("rep").alias("pivot"), F.sum(F.xxhash64("rep").cast("decimal(38,0)")).alias("m1"), F.bit_xor(F.xxhash64("rep", F.lit(1))).alias("m2"))
    # a bucket of two is settled by its pivot
    once = marks.where("size > 2").groupBy("size", "m1", "m2").agg(F.min("sig").alias("sig"), F.min("pivot").alias("pivot")).select("sig", "size", "pivot")
    return rows.join(once, "sig")


def _joint(members: DataFrame) -> DataFrame:
    """_unsettled rows in which the buckets of one pivot of more than BLOCK members are one, of all that are in any of
    them: such buckets have most of their members in common."""
    large = members.where(F.col("size") > BLOCK)
    if large.isEmpty():
        return members
    names = broadcast_if_small(materialize(large.groupBy("pivot").agg(F.min("sig").alias("joint")), "names"), 1_000_000)
    rows = materialize(large.join(names, "pivot").select(F.col("joint").alias("sig"), "rep", "c", "pivot").distinct(), "joint")
    sizes = broadcast_if_small(materialize(rows.groupBy("sig").agg(F.count("*").alias("size")), "sizes"), 1_000_000)
    return members.where(F.col("size") <= BLOCK).unionByName(rows.join(sizes, "sig"))


_PAIRS = "sig long, a long, b long"


def _pair_rows(sig: int, pairs: list[tuple[int, int]]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([sig] * len(pairs), pa.int64()), *(pa.array([x[i] for x in pairs], pa.int64()) for i in (0, 1))], ["sig", "a", "b"])


def _pairs_in_places(members: DataFrame, sketches: DataFrame, percent: int, forest: bool) -> DataFrame:
    """Pairs inside buckets that one task holds whole. A place gets each sketch once, whatever the number of its buckets."""
    before = F.sum("size").over(Window.partitionBy("pivot").orderBy("size", "sig")) - F.col("size")
    apart = members.where(F.col("size") > OWN_PLACE).select("sig", "size", "pivot").distinct().select("sig", F.floor(before / IN_PLACE).alias("nth"))
    some = members.join(broadcast_if_small(materialize(apart, "places"), 1_000_000), "sig", "left")
    placed = some.select(F.when(F.col("nth").isNull(), F.xxhash64("pivot")).otherwise(F.xxhash64("pivot", "nth")).alias("place"), "sig", "rep", "c")
    known = placed.select("place", "rep", "c").distinct().join(sketches, "rep").select("place", F.lit(None).cast("long").alias("sig"), "rep", "c", "n", "sketch")
    asked = placed.select("place", "sig", "rep", *(F.lit(None).cast(kind).alias(c) for c, kind in (("c", "long"), ("n", "long"), ("sketch", "binary"))))

    def run(batches):
        sets: dict[int, dict] = {}
        here, sig, bucket, out = None, None, [], []

        def settle():
            rows = [sets[rep] for rep in bucket if rep in sets]
            bucket.clear()
            if len(rows) > 1 and (pairs := block_pairs(rows, rows, percent, forest)):
                out.append(_pair_rows(sig, pairs))

        for batch in batches:
            for at, s, rep, c, n, sketch in zip(*(x.to_pylist() for x in batch.columns)):
                if bucket and (at != here or s != sig):
                    settle()
                if at != here:
                    sets.clear()
                here, sig = at, s
                if s is None:
                    sets[rep] = {"id": rep, "c": c, "n": n, "sketch": sketch}
                else:
                    bucket.append(rep)
            yield from out
            out.clear()
        settle()
        yield from out

    # a place's sketches come before its buckets
    return known.union(asked).repartition("place").sortWithinPartitions("place", F.asc_nulls_first("sig")).transform(arrow_map, run, _PAIRS)


def _pairs_of_blocks(members: DataFrame, sketches: DataFrame, percent: int, forest: bool) -> DataFrame:
    """Pairs inside large buckets, compared block against block."""
    spot = F.pmod(F.xxhash64("rep"), F.ceil(F.col("size") / BLOCK)).cast("int")
    rows = members.join(sketches, "rep").select("sig", spot.alias("block"), F.struct(F.col("rep").alias("id"), "c", "n", "sketch").alias("row"))
    blocks = materialize(rows.groupBy("sig", "block").agg(F.collect_list("row").alias("rows")), "blocks")
    right = blocks.select("sig", F.col("block").alias("other"), F.col("rows").alias("more"))
    met = blocks.join(right, "sig").where("block <= other").select("rows", F.when(F.col("block") < F.col("other"), F.col("more")).alias("more"), "sig")

    def run(batches):
        for batch in batches:
            for k in range(batch.num_rows):
                rows, more = (batch.column(c)[k].as_py() for c in (0, 1))
                yield _pair_rows(batch.column(2)[k].as_py(), block_pairs(rows, more or rows, percent, forest))

    return met.transform(arrow_map, run, _PAIRS)


def _bucket_pairs(members: DataFrame, sketches: DataFrame, percent: int, forest: bool) -> DataFrame:
    """Pairs inside buckets that their sketches don't rule out."""
    whole, large = members.where(F.col("size") <= BLOCK), members.where(F.col("size") > BLOCK)
    pairs = _pairs_in_places(whole, sketches, percent, forest)
    return pairs if large.isEmpty() else pairs.union(_pairs_of_blocks(large, sketches, percent, forest))


def component_of_classes(members: DataFrame, sketches: DataFrame, docs: DataFrame, width: int, percent: int) -> DataFrame:
    """members(sig, rep, pivot) of buckets, sketches(rep, n, sketch) -> node, component."""
    first = members.where("rep <> pivot").select(F.col("pivot").alias("a"), F.col("rep").alias("b")).distinct()
    links = _verify(_possible(first, sketches, percent), docs, width, percent)
    found = materialize(connected_components(links), "components")
    release(docs.sparkSession)
    for long, forest in ((False, True), (True, True), (True, False)):
        # what one component is left of is settled
        apart = materialize(_unsettled(members.select("sig", "rep"), found), "members")
        if apart.isEmpty():
            break
        apart = _joint(apart)
        if long:
            sketches = materialize(_long_sketches(docs, apart, width), "sketches")
        pairs = materialize(_bucket_pairs(apart, sketches, percent, forest), "pairs")
        links = materialize(_verify(pairs.select("a", "b").distinct(), docs, width, percent), "links")
        found = materialize(connected_components(links.union(found.select("node", "component"))), "components")
        # where all pairs of the forest hold, nothing in the bucket is left to join
        open_sigs = materialize(pairs.join(links, ["a", "b"], "left_anti").select("sig").distinct(), "open")
        members = apart.join(broadcast_if_small(open_sigs, 1_000_000), "sig", "left_semi")
        release(docs.sparkSession)
    return found


def classes_of_docs(base: DataFrame) -> DataFrame:
    """worded rows -> k1, k2, n_words, rep: documents with the same words, and the smallest of them."""
    return base.where("n_words > 0 and doc_id is not null").groupBy("k1", "k2").agg(F.min("doc_id").alias("rep"), F.max("n_words").alias("n_words"))


def components(docs: DataFrame, width: int = 3, percent: int = 90) -> DataFrame:
    """docs(doc_id, text) -> doc_id, n_shingles, component_id, class_id: one row per row of docs."""
    base = materialize(worded(docs, width), "words")
    classes = materialize(classes_of_docs(base), "classes")
    words = classes.agg(F.sum("n_words")).first()[0] or 0
    block_bits = max(4, min(23, math.ceil(math.log2(max(1, words) / IN_BLOCK)) + 1))
    wanted = broadcast_if_small(materialize(classes.select("rep").distinct(), "reps"), 1_000_000)
    texts = docs.select(F.col("doc_id").cast("long").alias("rep"), F.col("text").cast("string").alias("text")).join(wanted, "rep", "left_semi")
    facts = materialize(_met_in_blocks(described(texts, width, percent, block_bits), block_bits), "met")
    release(docs.sparkSession)
    sets = materialize(facts.where("n is not null").select("rep", "k1", "k2", "n", "sketch"), "sets")
    members = materialize(facts.where("sig is not null").select("sig", "rep", "pivot"), "members")
    discard(facts)
    sketches = sets.select("rep", "n", "sketch")
    found = component_of_classes(members, sketches, docs, width, percent)
    # rows that share a doc_id are one document, whatever classes they are in
    member = base.where("n_words > 0 and doc_id is not null").select("doc_id", "k1", "k2").join(classes.select("k1", "k2", "rep"), ["k1", "k2"]).select("doc_id", "rep")
    spread = member.groupBy("doc_id").agg(F.min("rep").alias("low"), F.max("rep").alias("high")).where("low <> high")
    same_id = materialize(member.join(spread, "doc_id").select(F.col("low").alias("a"), F.col("rep").alias("b")).distinct(), "same_id")
    if not same_id.isEmpty():
        extra = found.select(F.col("node").alias("a"), F.col("component").alias("b")).union(same_id)
        found = materialize(connected_components(extra), "components")
    sizes = sets.select("k1", "k2", F.col("n").alias("n_shingles")).distinct()
    named = classes.join(found.withColumnRenamed("node", "rep"), "rep", "left").select("k1", "k2", F.col("rep").alias("class_id"), F.coalesce("component", "rep").alias("component_id")).join(sizes, ["k1", "k2"])
    out = base.join(named, ["k1", "k2"], "left")
    alone = (F.col("n_words") == 0) | F.col("doc_id").isNull()
    size = F.when(F.col("n_words") == 0, F.lit(0).cast("long")).otherwise(F.coalesce("n_alone", "n_shingles"))
    return out.select("doc_id", size.alias("n_shingles"), F.when(alone, F.col("doc_id")).otherwise(F.col("component_id")).alias("component_id"), F.when(alone, F.col("doc_id")).otherwise(F.col("class_id")).alias("class_id"))


def keep(docs: DataFrame, width: int = 3, percent: int = 90) -> DataFrame:
    """One document of docs for each component: the one with its smallest id. Rows without words or
    without id stay. Rows that share an id are one document; of those that share id and text, the least
    by a hash of the whole row stays."""
    found = components(docs, width, percent)
    gone = found.where("component_id <> doc_id").select("doc_id").distinct()
    repeated = found.where("doc_id is not null and n_shingles > 0").groupBy("doc_id").count().where("count > 1").select("doc_id")
    gone, repeated = materialize(gone, "gone"), materialize(repeated, "repeated")
    rest = carry(docs, "doc_id").join(broadcast_if_small(gone, 1_000_000), "doc_id", "left_anti")
    some = broadcast_if_small(repeated, 1_000_000)
    again = rest.join(some, "doc_id", "left_semi").withColumn("text", F.col(f"{ROW}.text"))
    one = again.groupBy("doc_id", "text").agg(F.min_by(ROW, F.xxhash64(F.to_json(ROW))).alias(ROW))
    return uncarry(rest.join(some, "doc_id", "left_anti").select(ROW).union(one.select(ROW)))
