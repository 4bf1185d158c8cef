"""The table operator: related pairs of an ontology, for any of its three arguments bound."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from conceptframe.model import REFLEXIVE, Ontology, path_text
from conceptframe.plans import closure
from conceptframe.plans.edges import edges_for, unbounded
from conceptframe.plans.relexpr import Clause, clauses_of


def pick_seed(term1: str | None, term2: str | None) -> str:
    """The bound end from which a traversal starts: down from the ancestor, up from the child."""
    return "down" if term2 is not None else "up" if term1 is not None else "all"


def clause_pairs(ont: Ontology, clause: Clause, term1=None, term2=None, paths: str = "none", strategy: str = "auto", max_paths: int | None = None, max_depth: int | None = None) -> DataFrame:
    """(root, term, distance[, path]) of one clause; seeds are filtered before the traversal."""
    edges, deep = edges_for(clause, ont), unbounded(clause, ont)
    way = pick_seed(term1, term2)
    view = closure.swap(edges) if way == "up" else edges
    seed = {"down": term2, "up": term1, "all": None}[way]
    path = []
    if paths == "best":
        start = closure._start(view, seed, True)
        if way == "up":
            start = start.withColumn("path", F.reverse("path"))
        found, path = closure.best_rounds(view, start, deep, way == "up"), [F.col("path")]
    elif paths == "all":
        found, path = closure.simple_paths(view, seed, deep, max_paths, max_depth), [F.reverse("path").alias("path") if way == "up" else F.col("path")]
    else:
        mirrored = clause.single is None or ont.traits(clause.single).symmetric or ont.inverse_sub
        found = closure.pairs(view, seed, deep, ont.acyclic and not mirrored, strategy)
    if way == "up":
        found = found.select(F.col("term").alias("root"), F.col("root").alias("term"), "distance", *path)
    if term1 is not None and way == "down":
        found = found.where(F.col("term") == term1)
    return found


def stored_pairs(store, clause: Clause, term1=None, term2=None, with_path: bool = False) -> DataFrame | None:
    """The same from a closure store; None if it lacks the clause, the root or the paths."""
    if not store.holds(clause.key, term2, with_path):
        return None
    rows = store.read(clause.key, with_path)
    for column, bound in (("root", term2), ("term", term1)):
        if bound is not None:
            rows = rows.where(F.col(column) == bound)
    return rows


def _reflexive(ont: Ontology, clause: Clause, term1, term2, with_path: bool) -> DataFrame:
    terms = edges_for(clause, ont).select(F.explode(F.array("child", "ancestor")).alias("t")).distinct()
    for bound in (term1, term2):
        if bound is not None:
            terms = terms.where(F.col("t") == bound)
    path = [F.array("t").alias("path")] if with_path else []
    return terms.select(F.col("t").alias("root"), F.col("t").alias("term"), F.lit(0).alias("distance"), *path)


def closure_rows(ont: Ontology, term1: str | None = None, rel: str | None = None, term2: str | None = None, *, paths: str = "none", reflexive="auto", strategy: str = "auto", store=None, max_paths: int | None = None, max_depth: int | None = None) -> DataFrame:
    """-> child, relation, ancestor, distance, path.

    A closure store answers whatever it holds, by one lookup for each clause; the rest is traversed.
    max_paths and max_depth bound what paths='all' may list, and raise beyond it.

    paths: 'all' gives one row per simple path, 'best' one row per pair with its path, 'none' one row
    per pair with a null path. Without rel every property counts on its own. For a conjunction the
    distance is the largest over the clauses and the path joins the clauses' paths by ' & '."""
    if paths not in ("all", "best", "none"):
        raise ValueError(paths)
    if rel is None:
        each = [closure_rows(ont, term1, f'"{n}"', term2, paths=paths, reflexive=reflexive, strategy=strategy, store=store, max_paths=max_paths, max_depth=max_depth) for n in sorted(ont.properties)]
        return reduce(DataFrame.unionByName, each)
    clauses, with_path = clauses_of(rel, ont.aliases), paths != "none"
    parts = []
    for c in clauses:
        rows = stored_pairs(store, c, term1, term2, with_path) if store is not None and paths != "all" else None
        if rows is None:
            rows = clause_pairs(ont, c, term1, term2, paths, strategy, max_paths, max_depth)
        if reflexive is True or (reflexive == "auto" and c.single in REFLEXIVE):
            rows = rows.unionByName(_reflexive(ont, c, term1, term2, with_path))
        if paths == "best" and (reflexive is True or (reflexive == "auto" and c.single in REFLEXIVE)):
            rows = closure.best_paths(rows)
        text = path_text("path") if with_path else F.lit(None).cast("string")
        parts.append(rows.select("root", "term", "distance", text.alias("path")))
    first, *others = parts
    for other in others:
        right = other.select("root", "term", F.col("distance").alias("d2"), F.col("path").alias("p2"))
        first = first.join(right, ["root", "term"]).select("root", "term", F.greatest("distance", "d2").alias("distance"), F.concat_ws(" & ", "path", "p2").alias("path") if with_path else F.col("path"))
    name = rel.strip('"') if len(clauses) == 1 and clauses[0].single else " & ".join(c.key for c in clauses)
    return first.select(F.col("term").alias("child"), F.lit(name).alias("relation"), F.col("root").alias("ancestor"), "distance", "path")


def term_values(ont: Ontology, term: str | None = None, prop: str | None = None) -> DataFrame:
    """Datatype property values: term, property, typed columns."""
    rows = ont.values
    if term is not None:
        rows = rows.where(F.col("term") == term)
    return rows if prop is None else rows.where(F.col("property") == prop)
