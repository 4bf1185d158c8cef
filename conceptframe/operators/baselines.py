"""What the operators are compared with."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from conceptframe.functions.runtime import is_small, materialize
from conceptframe.model import Ontology
from conceptframe.operators.expand import closure_rows
from conceptframe.plans import closure


def equality(df: DataFrame, col: str, term: str) -> DataFrame:
    """Syntactic comparison only."""
    return df.where(F.col(col) == term)


def path_table(ont: Ontology, rel: str, term2: str) -> DataFrame:
    """Node, arc and path tables joined by hand: the names of all nodes below term2."""
    names = ont.terms().select(F.xxhash64("term").alias("id"), "term")
    paths = closure_rows(ont, None, rel, None).select("child", "ancestor")
    low, high = names.select(F.col("id").alias("low_id"), F.col("term").alias("child")), names.select(F.col("id").alias("high_id"), F.col("term").alias("ancestor"))
    table = paths.join(low, "child").join(high, "ancestor").select("low_id", "high_id")
    root = names.where(F.col("term") == term2).select(F.col("id").alias("high_id"))
    return table.join(root, "high_id").join(names, F.col("low_id") == F.col("id")).select("term")


def client_walk(ont: Ontology, relations: list[str], term2: str, max_edges: int = 1_000_000) -> DataFrame:
    """term: the storage-only way, which pulls the edges into the application and walks them there. Where
    there are more than max_edges, the walk goes to the edges, in rounds over tables; a baseline for tests."""
    spark = ont.spark
    edges = materialize(ont.edges.where(F.col("relation").isin(relations)).select("child", "ancestor").na.drop(), "edges")
    if not is_small(edges, max_edges):
        return closure.seminaive(edges, closure._start(edges, term2, False)).select("term")
    rows = edges.toArrow()
    names = pa.chunked_array([*rows["child"].chunks, *rows["ancestor"].chunks], pa.string()).unify_dictionaries().dictionary_encode().combine_chunks()
    codes, words = names.indices.to_numpy(), names.dictionary
    child, ancestor = codes[: len(rows)], codes[len(rows) :]
    order = np.argsort(ancestor, kind="stable")
    child, ancestor = child[order], ancestor[order]
    seen, todo = np.zeros(len(words), bool), np.flatnonzero(pc.equal(words, term2).to_numpy(zero_copy_only=False))
    while len(todo):
        low, high = np.searchsorted(ancestor, todo), np.searchsorted(ancestor, todo, side="right")
        below = np.unique(np.concatenate([child[a:b] for a, b in zip(low.tolist(), high.tolist())]))
        todo = below[~seen[below]]
        seen[todo] = True
    return spark.createDataFrame(pa.table({"term": words.filter(pa.array(seen)).cast(pa.string())}), "term string")


def mapping_join(df: DataFrame, col: str, mapping: DataFrame) -> DataFrame:
    """A mapping table (a, b) instead of an ontology."""
    return df.join(mapping, df[col] == mapping["a"]).drop("a")
