"""Quality rules whose thresholds adapt to each language and source.

A text that passes the base rules is reduced to four measures: shares of symbols, duplicate lines and
repeated words, and the mean word length. A share of k in n is taken as (k + 1/2) / (n + 1), so that
texts without any occurrence still differ by how much that says. A measure's place on a logarithmic
scale (octaves in 512 steps) is counted by (language, source): a quantile sketch that merges by adding
counts and is off by 0.2 % at most. Grouping sets merge the sketches of a language and of all documents
as well. A fence lies beyond a quartile by a multiple of the quartile distance on that scale, so it has
no constant in the measure's own unit. A group's fence is drawn towards its language's, and that to
the overall one, as if `prior` further documents had voted so; this holds at every size of a group.
The fences are joined back to filter.

Edge cases: a null or empty text has no words and fails the base rules; null language or source
counts as ''; ties and repeated rows are counted as often as they occur; empty tables give no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from conceptframe.functions.runtime import arrow_map, broadcast_if_small, materialize
from conceptframe.llm.common import ROW, carry, uncarry
from conceptframe.llm.text_stats import RULE_COUNTS, count_batches

PRIOR = 100
_STEPS = 9
#: measure -> (expression of its value in whole numbers, distance of the fence in halves of the quartile distance, whether there is a lower fence)
MEASURES = {
    "symbols": ("(2 * n_symbols + 1) * 1000000000 div (2 * word_chars + 2)", 3, False),
    "dup_lines": ("(2 * n_dup_lines + 1) * 1000000000 div (2 * n_lines + 2)", 3, False),
    "repeats": ("(2 * n_repeat_words + 1) * 1000000000 div (2 * n_words + 2)", 6, False),
    "word_length": ("1000 * word_chars div nullif(n_words, 0)", 8, True),
}
_COUNTS = ", ".join(f"{c} long" for c in RULE_COUNTS)


def counts(docs: DataFrame, *keep: str) -> DataFrame:
    """The named columns of docs and RULE_COUNTS of its text."""
    kinds = dict(docs.dtypes)
    schema = ", ".join([*(f"`{c}` {kinds[c]}" for c in keep), _COUNTS])
    return docs.select(F.col("text").cast("string"), *keep).transform(arrow_map, count_batches, schema)


def base_failed() -> Column:
    return F.expr("n_words < 50 or 100 * n_repeat_words > 50 * n_words")


def _place(value: str) -> str:
    """Place on the logarithmic scale: the octave, and within it the leading bits."""
    octave = f"(length(bin({value})) - 1)"
    lead = f"if({octave} >= {_STEPS}, shiftright({value}, greatest({octave} - {_STEPS}, 0)), shiftleft({value}, greatest({_STEPS} - {octave}, 0)))"
    return f"({octave} * {1 << _STEPS} + {lead})"


def sketches(stats: DataFrame) -> DataFrame:
    """stats(lang, source, RULE_COUNTS) -> lang, source, measure, bin, n for texts that pass the base rules."""
    measures = ", ".join(f"'{m}', {_place(f'({e})')}" for m, (e, _, _) in MEASURES.items())
    return (
        stats.where(~base_failed())
        .select(F.coalesce("lang", F.lit("")).alias("lang"), F.coalesce("source", F.lit("")).alias("source"), F.expr(f"stack({len(MEASURES)}, {measures}) as (measure, bin)"))
        .groupBy("lang", "source", "measure", "bin")
        .agg(F.count("*").alias("n"))
    )


def merged(sketch: DataFrame) -> DataFrame:
    """Sketches of sources, of languages and of everything; level 0, 1, 3 and nulls for what was merged."""
    return sketch.groupingSets([["lang", "source", "measure", "bin"], ["lang", "measure", "bin"], ["measure", "bin"]], "lang", "source", "measure", "bin").agg(
        F.sum("n").alias("n"), (F.grouping_id("lang", "source", "measure", "bin").cast("int") / 4).cast("int").alias("level")
    )


def group_fences(sketch: DataFrame) -> DataFrame:
    """level, lang, source, measure, total, q1, q3 and twice the fences low2, high2 of every group by itself."""
    every = materialize(merged(sketch), "sketches")
    # a group has at most as many rows as the scale has places, however many documents it holds
    ranked = every.selectExpr(
        "*",
        "sum(n) over (partition by level, lang, source, measure order by bin) as up_to",
        "sum(n) over (partition by level, lang, source, measure) as total",
    )
    quartiles = ranked.groupBy("level", "lang", "source", "measure").agg(
        F.max("total").alias("total"), F.expr("min(bin) filter (where 4 * up_to >= total)").alias("q1"), F.expr("min(bin) filter (where 4 * up_to >= 3 * total)").alias("q3")
    )
    reach = F.create_map(*[F.lit(x) for m, (_, w, _) in MEASURES.items() for x in (m, w)])[F.col("measure")] * (F.col("q3") - F.col("q1"))
    return quartiles.withColumn("low2", F.greatest(2 * F.col("q1") - reach, F.lit(0))).withColumn("high2", 2 * F.col("q3") + reach)


def fences(sketch: DataFrame, prior: int = PRIOR) -> DataFrame:
    """lang, source -> low_<measure>, high_<measure>: twice the places of the fences."""
    wide = group_fences(sketch).groupBy("level", "lang", "source").agg(
        F.max("total").alias("total"), *[F.max(F.when(F.col("measure") == m, F.col(f"{side}2"))).alias(f"{side}_{m}") for m in MEASURES for side in ("low", "high")]
    )
    sides = [f"{side}_{m}" for m in MEASURES for side in ("low", "high")]
    wide = materialize(wide, "fences")

    def drawn(own: str, total: str, towards: str):
        return F.struct(*[F.expr(f"({total} * {own}.{s} + {prior} * {towards}.{s}) div ({total} + {prior})").alias(s) for s in sides])

    overall = wide.where("level = 3").select(F.struct(*sides).alias("overall"))
    by_lang = wide.where("level = 1").select("lang", F.col("total").alias("lang_total"), F.struct(*sides).alias("by_lang")).join(F.broadcast(overall)).select("lang", drawn("by_lang", "lang_total", "overall").alias("by_lang"))
    own = wide.where("level = 0").select("lang", "source", "total", F.struct(*sides).alias("own"))
    return own.join(by_lang, "lang").select("lang", "source", drawn("own", "total", "by_lang").alias("f")).select("lang", "source", "f.*")


def _inside() -> Column:
    """No measure lies beyond a fence of its group."""
    tests = [f"2 * {_place(f'({e})')} <= high_{m}" + (f" and 2 * {_place(f'({e})')} >= low_{m}" if both else "") for m, (e, _, both) in MEASURES.items()]
    return F.expr(" and ".join(f"coalesce({t}, true)" for t in tests))


def judge(stats: DataFrame, bounds: DataFrame) -> DataFrame:
    """stats(lang, source, RULE_COUNTS, ...) with base_failed and kept added; stats isn't shuffled
    unless there are more groups than a broadcast may hold, and a hot group can then be split."""
    limits = broadcast_if_small(materialize(bounds, "bounds")).withColumnsRenamed({"lang": "__lang", "source": "__source"})
    joined = stats.join(limits, (F.coalesce("lang", F.lit("")) == F.col("__lang")) & (F.coalesce("source", F.lit("")) == F.col("__source")), "left")
    return joined.withColumn("base_failed", base_failed()).withColumn("kept", ~F.col("base_failed") & _inside())


def verdicts(docs: DataFrame, prior: int = PRIOR) -> DataFrame:
    """docs(doc_id, text, lang, source) -> doc_id, counts, base_failed, kept."""
    stats = materialize(counts(docs, "doc_id", "lang", "source"), "stats")
    return judge(stats, fences(sketches(stats), prior)).select("doc_id", *RULE_COUNTS, "base_failed", "kept")


def keep(docs: DataFrame, prior: int = PRIOR) -> DataFrame:
    """The rows of docs whose verdict is to keep them, with all their columns."""
    bounds = fences(sketches(counts(docs, "lang", "source")), prior)
    return uncarry(judge(counts(carry(docs, "text", "lang", "source"), ROW, "lang", "source"), bounds).where("kept"))
