"""Personal data by bootstrapped contextual extraction.

Fixed expressions find the seeds: e-mail addresses, IP addresses, card and phone numbers. The words
around a seed make lexical patterns (two words before; one before and one after; a label that ends in a
colon or equals sign). Strings that look
like an identifier but fail the fixed expressions - written-out addresses, numbers with other
separators, wrong check digits, no plus sign - are the instances that may be discovered. Secrets are a
fifth kind: opaque strings of letters and digits, of which those assigned to a word for a credential are
the seeds; they are listed apart from the four kinds. Patterns
and instances form a graph, scored in turns: a pattern by the share of its instances that are trusted,
an instance by the patterns that hold it (noisy or), until no score rises: instances found in one
round vouch for patterns that no seed has. Instances above a threshold add their spans; the
seeds' spans stay. Copies of a passage give one edge, however often it is repeated.

Spans are in code points, end exclusive. Edge cases: null text is empty, without spans; repeated rows
give repeated results; a null doc_id stays null; a match that fails its test is dropped, not retried.
"""

from __future__ import annotations

import bisect
import re

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from conceptframe.functions.runtime import arrow_map, materialize
from conceptframe.llm.common import ROW, carry, uncarry

KINDS = ("email", "ip", "card", "phone")
SECRET = len(KINDS)
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)+")
# a run of digits is entered at its start only, which changes no leftmost match and keeps time linear
_IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
_CARD = re.compile(r"(?<![0-9])[0-9](?:[ -]?[0-9])++")
_PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")
_DIGIT = re.compile(r"[0-9]")
_NUMBER = re.compile(r"(?<![A-Za-z0-9])[+(]?[0-9](?:[0-9 ().,:_/\[\]-]*[0-9])?")
_WRITTEN_AT = re.compile(r"@| ?[\[(]at[\])] ?", re.IGNORECASE)
_WRITTEN_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:(?:\.| ?[\[(]dot[\])] ?)[A-Za-z0-9-]+)*", re.IGNORECASE)
_FOUR = re.compile(r"([0-9]{1,3})( ?\[\.\] ?|[-_:,/])([0-9]{1,3})\2([0-9]{1,3})\2([0-9]{1,3})")
_LETTERS = re.compile(r"[^\W\d_]+")
_OPAQUE = re.compile(r"(?<![A-Za-z0-9+/_-])[A-Za-z0-9+/_-]{16,}+")
_LABEL = re.compile(r"([^\W\d_]+)[\"']?\s*[:=]+>?\s*[\"'(<]*\Z")
#: Fixed words for a credential, as the end of a label.
_CREDENTIAL = re.compile(r"(?:token|secret|password|passwd|passphrase|apikey|key|credential|credentials)\Z", re.IGNORECASE)
_NEAR = 80
#: Scores that rise by less have settled.
_SETTLED = 1e-6


def _luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = int(c) << (i & 1)
        total += d - 9 if d > 9 else d
    return total % 10 == 0


def emails(text: str) -> list[tuple[int, int]]:
    found, end, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > end and text[start - 1] in _LOCAL:
            start -= 1
        if start < at and (m := _DOMAIN.match(text, at + 1)):
            end = m.end()
            found.append((start, end))
        at = text.find("@", max(at + 1, end))
    return found


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(kind, start, end) of every seed, by kind and start."""
    spans = [(0, a, b) for a, b in emails(text)]
    if _DIGIT.search(text):
        spans += [(1, *m.span()) for m in _IP.finditer(text) if all(int(p[-4:]) <= 255 and not p[:-4].strip("0") for p in m[0].split("."))]
        for m in _CARD.finditer(text):
            digits = m[0].replace(" ", "").replace("-", "")
            if 16 <= len(digits) <= 19 and _luhn(digits):
                spans.append((2, *m.span()))
        spans += [(3, *m.span()) for m in _PHONE.finditer(text) if 8 <= sum(map(str.isdigit, m[0])) <= 15]
    return spans


def lookalikes(text: str) -> list[tuple[int, int, int]]:
    """(kind, start, end) of strings shaped like an identifier of a kind, seeds included."""
    found = []
    for m in _WRITTEN_AT.finditer(text):
        start = m.start()
        while start and text[start - 1] in _LOCAL:
            start -= 1
        if start < m.start() and (d := _WRITTEN_DOMAIN.match(text, m.end())):
            found.append((0, start, d.end()))
    for m in _NUMBER.finditer(text):
        if f := _FOUR.fullmatch(m[0]):
            if all(int(f[k]) <= 255 for k in (1, 3, 4, 5)):
                found.append((1, *m.span()))
                continue
        n = sum("0" <= c <= "9" for c in m[0])
        if 13 <= n <= 19:
            found.append((2, *m.span()))
        elif 7 <= n <= 12:
            found.append((3, *m.span()))
    for m in _OPAQUE.finditer(text):
        if _DIGIT.search(m[0]) and _LETTERS.search(m[0]):
            found.append((SECRET, *m.span()))
    return found


def is_credential(text: str, start: int) -> bool:
    """Whether what starts there is assigned to a word for a credential."""
    label = _LABEL.search(text[max(0, start - _NEAR) : start])
    return bool(label and _CREDENTIAL.search(label[1]))


def contexts(text: str, start: int, end: int) -> list[str]:
    """The lexical patterns around a span: two words before; one before and one after; a label before."""
    label = _LABEL.search(text[max(0, start - _NEAR) : start])
    before = _LETTERS.findall(text[max(0, start - _NEAR) : start].lower())[-2:]
    after = _LETTERS.findall(text[end : end + _NEAR].lower())[:1]
    found = [f"{before[0]} {before[1]} _"] if len(before) == 2 else []
    found += [f"{label[1].lower()}: _"] if label else []
    return found + [f"{before[-1]} _ {after[0]}"] if before and after else found


def _key(text: str) -> int:
    return xxhash.xxh3_64_intdigest(text.encode("utf-8", "surrogatepass")) - (1 << 63)


def _merged(spans: list[tuple[int, int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for a, b in sorted((a, b) for _, a, b in spans):
        if out and a < out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


def read(text: str | None) -> tuple[list, list]:
    """-> seeds (kind, start, end); instances (kind, start, end, key, seed, pattern keys)."""
    if not text:
        return [], []
    seeds = base_spans(text)
    taken = _merged(seeds)
    starts = [a for a, _ in taken]
    instances = [(k, a, b, True) for k, a, b in seeds]
    for k, a, b in lookalikes(text):
        at = bisect.bisect_left(starts, b) - 1  # the last seed that starts before the end
        if at < 0 or taken[at][1] <= a:
            instances.append((k, a, b, k == SECRET and is_credential(text, a)))
    return seeds, [(k, a, b, _key(f"{k}:{text[a:b].lower()}"), seed, sorted({_key(f"{k}:{p}") for p in contexts(text, a, b)})) for k, a, b, seed in instances]


_SPAN = pa.struct([("kind", pa.int32()), ("start", pa.int32()), ("end", pa.int32())])
_INSTANCE = pa.struct([*_SPAN, ("key", pa.int64()), ("seed", pa.bool_()), ("patterns", pa.list_(pa.int64()))])
SPANS = "array<struct<kind:int,start:int,end:int>>"
INSTANCES = "array<struct<kind:int,start:int,end:int,key:bigint,seed:boolean,patterns:array<bigint>>>"


def scan(docs: DataFrame, *keep: str) -> DataFrame:
    """The named columns of docs with seeds and instances of its text."""
    kinds = dict(docs.dtypes)

    def run(batches):
        for batch in batches:
            seeds, instances = [], []
            for text in batch.column(0):
                s, i = read(text.as_py())
                seeds.append([dict(zip(("kind", "start", "end"), x)) for x in s])
                instances.append([dict(zip(("kind", "start", "end", "key", "seed", "patterns"), x)) for x in i])
            yield pa.RecordBatch.from_arrays(batch.columns[1:] + [pa.array(seeds, pa.list_(_SPAN)), pa.array(instances, pa.list_(_INSTANCE))], batch.schema.names[1:] + ["seeds", "instances"])

    schema = ", ".join([*(f"`{c}` {kinds[c]}" for c in keep), f"seeds {SPANS}", f"instances {INSTANCES}"])
    return docs.select(F.col("text").cast("string"), *keep).transform(arrow_map, run, schema)


def trusted_instances(scanned: DataFrame, rounds: int | None = None, min_instances: int = 3, min_pattern: float = 0.7, min_instance: float = 0.8) -> DataFrame:
    """scanned(instances) -> key of every instance that is trusted at the end and has a pattern that may discover.

    pattern score: sum of its instances' trust / (their number + 1), if at least min_instances are
    trusted; instance score: 1 - product of (1 - score) over its patterns of at least min_pattern.
    Scores never fall from one round to the next; rounds end when none rises, or after `rounds`."""
    edges = materialize(
        scanned.select(F.explode("instances").alias("i")).select("i.key", "i.seed", F.explode("i.patterns").alias("pattern")).groupBy("pattern", "key").agg(F.max("seed").alias("seed")), "edges"
    )
    # what is a seed somewhere is trusted everywhere
    stated = edges.where("seed").select("key").distinct().withColumn("stated", F.lit(True))
    edges = edges.join(stated, "key", "left").select("pattern", "key", F.coalesce("stated", F.lit(False)).alias("seed"))
    # a pattern of fewer instances can never score, one of seeds only has nothing to discover; which others count is found anew each round
    able = edges.groupBy("pattern").agg(F.count("*").alias("n"), F.sum(F.col("seed").cast("int")).alias("n_seed")).where((F.col("n") >= min_instances) & (F.col("n") > F.col("n_seed"))).select("pattern")
    edges = materialize(edges.join(able, "pattern", "left_semi"), "edges")
    trust = materialize(edges.groupBy("key").agg(F.max("seed").alias("seed")).withColumn("trust", F.col("seed").cast("double")), "trust")
    done = 0
    while rounds is None or done < rounds:
        done += 1
        patterns = edges.join(trust.select("key", "trust"), "key").groupBy("pattern").agg((F.sum("trust") / (F.count("*") + 1)).alias("score"), F.sum((F.col("trust") >= min_instance).cast("int")).alias("n_trusted"))
        good = patterns.where((F.col("n_trusted") >= min_instances) & (F.col("score") >= min_pattern)).select("pattern", "score")
        doubt = F.sum(F.log(F.greatest(1 - F.col("score"), F.lit(1e-9))))
        scored = edges.where("not seed").join(good, "pattern").groupBy("key").agg((1 - F.exp(doubt)).alias("now"))
        both = trust.join(scored, "key", "left").select("key", "seed", F.when(F.col("seed"), 1.0).otherwise(F.coalesce("now", F.lit(0.0))).alias("trust"), F.col("trust").alias("was"))
        moved = materialize(both, "trust")
        trust = moved.select("key", "seed", "trust")
        if moved.where(F.col("trust") - F.col("was") > _SETTLED).isEmpty():
            break
    return trust.where(F.col("trust") >= min_instance).select("key")


def _span_text(spans) -> F.Column:
    kind = lambda s: F.element_at(F.array(*[F.lit(k) for k in (*KINDS, "secret")]), s["kind"] + 1)
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", kind(s), s["start"].cast("string"), s["end"].cast("string"))), ",")


def _stated() -> F.Column:
    """Instances that are seeds but none of the four kinds'."""
    return F.transform(F.filter("instances", lambda i: i["seed"] & (i["kind"] == SECRET)), lambda i: F.struct(i["kind"].alias("kind"), i["start"].alias("start"), i["end"].alias("end")))


def detect(docs: DataFrame, rounds: int | None = None) -> DataFrame:
    """docs(doc_id, text) -> doc_id, seeds, spans (seeds and discoveries of the four kinds, by kind and
    start), secrets (the same of the fifth)."""
    # ids of rows are written with them, so they don't change when a task is repeated
    scanned = materialize(scan(docs, "doc_id").withColumn("row_id", F.monotonically_increasing_id()), "pii")
    keys = trusted_instances(scanned, rounds)
    added = (
        scanned.select("row_id", F.explode(F.filter("instances", lambda i: ~i["seed"])).alias("i"))
        .select("row_id", F.col("i.key").alias("key"), F.struct("i.kind", "i.start", "i.end").alias("span"))
        .join(keys, "key")
        .groupBy("row_id")
        .agg(F.collect_list("span").alias("added"))
    )
    every = F.array_sort(F.concat("seeds", "stated", F.coalesce("added", F.array().cast(SPANS))))
    both = scanned.select("row_id", "doc_id", "seeds", _stated().alias("stated")).join(added, "row_id", "left").select("doc_id", "seeds", every.alias("every"))
    return both.select("doc_id", "seeds", F.filter("every", lambda s: s["kind"] < SECRET).alias("spans"), F.filter("every", lambda s: s["kind"] == SECRET).alias("secrets"))


def digest(docs: DataFrame) -> DataFrame:
    """Counts and digest of the seeds' spans, all spans as text, and how many there are, secrets included."""
    found = detect(docs)

    def count(kind: int) -> F.Column:
        return F.size(F.filter("seeds", lambda s: s["kind"] == kind)).cast("long")

    counts = [count(k).alias(f"n_{name}") for k, name in enumerate(KINDS)]
    return found.select("doc_id", *counts, F.sha2(_span_text("seeds"), 256).alias("base_sha256"), _span_text("spans").alias("spans"), F.size("secrets").cast("long").alias("n_secret"), (F.size("spans") + F.size("secrets")).cast("long").alias("n_found"))


def masked(text: str, spans: list[tuple[int, int, int]]) -> str:
    """text with every span replaced by its kind; of spans that overlap, the first and longest names the whole."""
    out, at = [], 0
    for start, end, kind in sorted((a, b, k) for k, a, b in spans):
        if start >= at:
            out += [text[at:start], f"<{(*KINDS, 'secret')[kind].upper()}>"]
        at = max(at, end)
    return "".join(out) + text[at:]


def _spans_of(kind_start_end) -> list[tuple[int, int, int]]:
    return [(x["kind"], x["start"], x["end"]) for x in kind_start_end]


def mask(docs: DataFrame, rounds: int | None = None) -> DataFrame:
    """docs with personal data in text replaced by its kind, and n_chars counted anew; other columns stay.

    A text with nothing to discover is masked by the worker that reads it. Two functions in one stage would
    take two workers a task, and those that then idle keep their memory for as long as others work."""
    keys = trusted_instances(scan(docs), rounds)
    carried = carry(docs, "text").select(F.col("text").cast("string").alias("text"), ROW)
    kind = carried.schema[ROW].dataType.simpleString()
    out = f"{ROW} {kind}, new_text string"

    def run_plain(batches):
        for batch in batches:
            texts, plain = [], []
            for text in batch.column(0):
                text = text.as_py()
                seeds, instances = read(text)
                plain.append(all(seed for *_, seed, _ in instances))
                if plain[-1]:
                    spans = seeds + [(k, a, b) for k, a, b, _, _, _ in instances if k == SECRET]
                    texts.append(masked(text, spans) if spans else text)
            yield pa.RecordBatch.from_arrays([batch.column(1).filter(pa.array(plain, pa.bool_())), pa.array(texts, pa.string())], [ROW, "new_text"])

    alike = F.filter("instances", lambda i: ~i["seed"])
    # rows of equal id and text have equal spans
    unsure = scan(carried, ROW).where(F.size(alike) > 0).withColumn("id", F.struct(F.col(f"{ROW}.doc_id"), F.sha2(f"{ROW}.text", 256)))
    added = (
        unsure.select("id", F.explode(alike).alias("i")).select("id", F.col("i.key").alias("key"), F.struct("i.kind", "i.start", "i.end").alias("span"))
        .join(keys, "key").groupBy("id").agg(F.collect_set("span").alias("added"))
    )
    # a merge join shuffles both sides, so the rows leave the stage that scans them before they are masked
    on = added.select(F.col("id").alias("other"), "added").hint("merge")
    rest = unsure.join(on, F.col("id").eqNullSafe(F.col("other")), "left").select(ROW, F.concat("seeds", _stated(), F.coalesce("added", F.array().cast(SPANS))).alias("spans"))

    def run(batches):
        for batch in batches:
            texts = [masked(t.as_py(), _spans_of(s.as_py())) for t, s in zip(batch.column(0), batch.column(1))]
            yield pa.RecordBatch.from_arrays([batch.column(2), pa.array(texts, pa.string())], [ROW, "new_text"])

    done = carried.transform(arrow_map, run_plain, out).union(rest.select(F.col(f"{ROW}.text").cast("string").alias("t"), "spans", ROW).transform(arrow_map, run, out))
    changed = {"text": F.col("new_text"), "n_chars": F.length("new_text").cast("long")}
    return done.select(*[changed.get(c, F.col(f"{ROW}.`{c}`")).alias(c) for c in docs.columns])
