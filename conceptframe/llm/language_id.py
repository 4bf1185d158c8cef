"""Language identification: multinomial naive Bayes over hashed character n-grams.

Texts are lower-cased and turned into code points; every n-gram of the given orders is hashed into
`buckets` columns by array arithmetic. Learning adds up one row of counts per language in each task,
then in Spark; what reaches the driver is languages x buckets numbers, whatever the input's size. The
smoothed log-probability matrix is broadcast, and a batch of texts is scored at once: the matrix rows
of all its n-grams are gathered and summed by document.

It is fitted on a share of the labelled rows, about `fit_rows` of them, chosen by a hash of the id;
their whole texts are used. Edge cases: null text or a text without letters is `und` with score 0;
rows with null lang or null id teach nothing; with nothing to learn every text is `und`; equal scores
go to the first language by name; a text of fewer characters than an n-gram is padded by blanks.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from conceptframe.functions.runtime import arrow_map
from conceptframe.llm.common import ROW, carry, hash_share, held_out, learnable, uncarry

FIT_ROWS = 20_000
BUCKETS = 1 << 15
ORDERS = (2, 3)
_LETTER = re.compile(r"[^\W\d_]")
_SLAB = 1 << 18
_PRIME = np.uint32(0x9E3779B1)


def has_letter(text: str | None) -> bool:
    return bool(text) and any(map(str.isalpha, text[:64])) or bool(text and any(m[0].isalpha() for m in _LETTER.finditer(text)))


def hashed(text: str, buckets: int = BUCKETS) -> np.ndarray:
    """Bucket of every n-gram of the text, padded by a blank on either side."""
    points = np.frombuffer(f" {text.lower()} ".encode("utf-32-le", "surrogatepass"), "<u4")
    grams = []
    for order in ORDERS:
        h = np.full(max(0, len(points) - order + 1), order, np.uint32)
        for k in range(order):
            h = (h ^ points[k : k + len(h)]) * _PRIME
            h ^= h >> np.uint32(15)
        grams.append(h & np.uint32(buckets - 1))
    return np.concatenate(grams)


def count_grams(rows: DataFrame, buckets: int = BUCKETS) -> DataFrame:
    """rows(lang, text) -> lang, n documents, counts as an array, summed over all rows."""

    def run(batches):
        seen: dict[str, np.ndarray] = {}
        docs: dict[str, int] = {}
        for batch in batches:
            for lang, text in zip(batch.column(0).to_pylist(), batch.column(1)):
                into = seen.setdefault(lang, np.zeros(buckets, np.int64))
                into += np.bincount(hashed(text.as_py() or "", buckets), minlength=buckets)
                docs[lang] = docs.get(lang, 0) + 1
        for lang, grams in seen.items():
            used = np.flatnonzero(grams)
            yield pa.RecordBatch.from_arrays(
                [pa.array([lang] * len(used)), pa.array(used, pa.int32()), pa.array(grams[used]), pa.array([docs[lang]] + [0] * (len(used) - 1), pa.int64())], ["lang", "bucket", "n", "docs"]
            )

    return rows.select("lang", "text").transform(arrow_map, run, "lang string, bucket int, n long, docs long").groupBy("lang", "bucket").agg(F.sum("n").alias("n"), F.sum("docs").alias("docs"))


class NaiveBayes:
    """languages in order of name; log_p[bucket, language] and prior[language]."""

    def __init__(self, languages: list[str], log_p: np.ndarray, prior: np.ndarray):
        self.languages, self.log_p, self.prior = languages, log_p, prior

    def score(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """-> (index of the likeliest language, its posterior) of each text.

        The n-grams of many texts are gathered as one sparse batch, a slab at a time: the matrix rows of all of
        them are taken at once and summed by text."""
        totals = np.zeros((len(texts), len(self.languages)))
        held, owner, size = [], [], 0

        def gather() -> None:
            rows = np.take(self.log_p, np.concatenate(held), axis=0)
            starts = np.cumsum([0, *map(len, held[:-1])])
            np.add.at(totals, owner, np.add.reduceat(rows, starts, axis=0, dtype=np.float64))

        for i, text in enumerate(texts):
            grams = hashed(text, len(self.log_p))
            for at in range(0, len(grams), _SLAB):
                held.append(grams[at : at + _SLAB])
                owner.append(i)
                size += len(held[-1])
                if size >= _SLAB:
                    gather()
                    held, owner, size = [], [], 0
        if held:
            gather()
        totals += self.prior
        best = totals.argmax(axis=1)
        return best, 1 / np.exp(totals - totals.max(axis=1, keepdims=True)).sum(axis=1)


def fit(docs: DataFrame, fit_rows: int = FIT_ROWS, buckets: int = BUCKETS, alpha: float = 0.5) -> NaiveBayes:
    """docs(doc_id, text, lang): learns from rows with text, language and an id that isn't held out."""
    rows = docs.where(learnable(F.col("doc_id")) & F.col("lang").isNotNull() & F.col("text").isNotNull()).select("doc_id", "lang", "text")
    share = hash_share(rows, "doc_id", rows.count(), fit_rows)
    grams = count_grams(share, buckets).toPandas()
    languages = sorted(grams["lang"].unique())
    table, prior = np.full((buckets, len(languages)), alpha), np.zeros(len(languages))
    for k, lang in enumerate(languages):
        own = grams[grams["lang"] == lang]
        table[own["bucket"].to_numpy(), k] += own["n"].to_numpy()
        prior[k] = np.log(own["docs"].sum())
    log_p = (np.log(table) - np.log(table.sum(axis=0))).astype(np.float32)
    return NaiveBayes(languages, log_p, prior)


def predict(docs: DataFrame, model: NaiveBayes, *keep: str) -> DataFrame:
    """The named columns of docs with lang_pred and score of its text."""
    kinds = dict(docs.dtypes)
    shared = docs.sparkSession.sparkContext.broadcast((model.languages, model.log_p, model.prior))

    def run(batches):
        nb = NaiveBayes(*shared.value)
        for batch in batches:
            texts = [t.as_py() for t in batch.column(0)]
            at = [i for i, t in enumerate(texts) if nb.languages and has_letter(t)]
            pred, score = ["und"] * len(texts), np.zeros(len(texts))
            if at:
                best, posterior = nb.score([texts[i] for i in at])
                score[at] = posterior
                for i, k in zip(at, best):
                    pred[i] = nb.languages[k]
            yield pa.RecordBatch.from_arrays(batch.columns[1:] + [pa.array(pred, pa.string()), pa.array(score)], batch.schema.names[1:] + ["lang_pred", "score"])

    schema = ", ".join([*(f"`{c}` {kinds[c]}" for c in keep), "lang_pred string, score double"])
    return docs.select(F.col("text").cast("string"), *keep).transform(arrow_map, run, schema)


def identify(docs: DataFrame, fit_rows: int = FIT_ROWS) -> DataFrame:
    """docs(doc_id, text, lang) -> doc_id, held_out, lang_pred, score."""
    return predict(docs, fit(docs, fit_rows), "doc_id").select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score")


def keep(docs: DataFrame, min_score: float = 0.6, fit_rows: int = FIT_ROWS) -> DataFrame:
    """The rows of docs in a language that was recognised with at least min_score."""
    scored = predict(carry(docs, "text"), fit(docs, fit_rows), ROW)
    return uncarry(scored.where((F.col("lang_pred") != "und") & (F.col("score") >= min_score)))
