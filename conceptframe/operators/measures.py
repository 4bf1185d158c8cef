"""Measures: sizes and ratios of closures, linearity of run times, selectivity."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from conceptframe.model import Ontology
from conceptframe.operators.expand import closure_rows


def expansion(ont: Ontology, rel: str) -> DataFrame:
    """Terms, edges, closure pairs and their ratios for one relation."""
    edges = ont.edges.where(F.col("relation") == rel)
    n_terms = edges.select(F.explode(F.array("child", "ancestor")).alias("t")).agg(F.countDistinct("t").alias("n_terms"))
    n_edges = edges.agg(F.count("*").alias("n_edges"))
    n_pairs = closure_rows(ont, None, rel, None).agg(F.count("*").alias("n_pairs"))
    both = n_terms.join(F.broadcast(n_edges)).join(F.broadcast(n_pairs))
    return both.select("*", F.round(F.col("n_pairs") / F.col("n_terms"), 4).alias("pairs_per_term"), F.round(F.col("n_pairs") / F.col("n_edges"), 4).alias("pairs_per_edge"))


def linearity(points: DataFrame, size: str, seconds: str) -> DataFrame:
    """Least-squares line of seconds over size, and how well it fits."""
    y, x = F.col(seconds), F.col(size)
    return points.agg(F.regr_slope(y, x).alias("slope"), F.regr_intercept(y, x).alias("intercept"), F.regr_r2(y, x).alias("r2"))


def selectivity(matched: DataFrame, whole: DataFrame) -> DataFrame:
    return matched.agg(F.count("*").alias("m")).join(F.broadcast(whole.agg(F.count("*").alias("n")))).select("m", "n", (F.col("m") / F.col("n")).alias("selectivity"))


def recall(found: DataFrame, wanted: DataFrame) -> DataFrame:
    """How many of the wanted rows another method finds; 0 of none is 1."""
    n = found.agg(F.count("*").alias("n_found")).join(F.broadcast(wanted.agg(F.count("*").alias("n_wanted"))))
    return n.select("*", F.when(F.col("n_wanted") > 0, F.col("n_found") / F.col("n_wanted")).otherwise(1.0).alias("recall"))
