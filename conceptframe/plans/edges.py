"""The edges that a clause may follow: subproperties, inverses, mirror images, equal individuals."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from conceptframe.model import BOOTSTRAP, Ontology
from conceptframe.plans.relexpr import Clause


def compose_rules(sub_of, inverse_sub) -> set[tuple[str, str, int]]:
    """Closure of (f, g, parity): parity 0 if f(x, y) implies g(x, y), 1 if it implies g(y, x).

    Two rules in a row add their parities, which covers all compositions of the two kinds."""
    known = {(f, g, 0) for f, g in sub_of} | {(f, g, 1) for f, g in inverse_sub}
    fresh = set(known)
    while fresh:
        fresh = {(f, h, p ^ q) for f, g, p in fresh for g2, h, q in known if g == g2} | {(f, h, p ^ q) for f, g, p in known for g2, h, q in fresh if g == g2}
        fresh -= known
        known |= fresh
    return known


def contributors(ont: Ontology, names) -> dict[str, set[tuple[str, int]]]:
    """name -> properties whose facts are facts of it, with parity; a symmetric name mirrors itself."""
    rules = compose_rules(ont.sub_of, set(ont.inverse_sub) | {(n, n) for n, t in (BOOTSTRAP | ont.properties).items() if t.symmetric})
    return {n: {(n, 0)} | {(f, p) for f, g, p in rules if g == n} for n in names}


def canonical(df: DataFrame, same_as: DataFrame | None, *columns: str) -> DataFrame:
    """Replace the named term columns by the representative of their group of equal individuals."""
    if same_as is None:
        return df
    for c in columns:
        named = same_as.select(F.col("member").alias("__m"), F.col("canonical").alias("__c"))
        df = df.join(named, df[c] == F.col("__m"), "left").withColumn(c, F.coalesce("__c", c)).drop("__m", "__c")
    return df


def universe(ont: Ontology) -> list[str]:
    """Object properties that NOT ranges over; the bootstrap vocabulary is left out."""
    return sorted(n for n in ont.properties if n not in BOOTSTRAP)


def edges_for(clause: Clause, ont: Ontology) -> DataFrame:
    """(child, ancestor), distinct. Filtering by relation reaches the scan of the stored edges."""
    for n in clause.positive | (clause.negative or frozenset()):
        ont.traits(n)
    wanted = contributors(ont, clause.names(universe(ont)))
    ways = {w for found in wanted.values() for w in found}
    straight, swapped = sorted(f for f, p in ways if p == 0), sorted(f for f, p in ways if p == 1)
    parts = [ont.edges.where(F.col("relation").isin(straight)).select("child", "ancestor")]
    if swapped:
        parts.append(ont.edges.where(F.col("relation").isin(swapped)).select(F.col("ancestor").alias("child"), F.col("child").alias("ancestor")))
    edges = parts[0] if len(parts) == 1 else parts[0].union(parts[1])
    if ont.same_as is not None:
        edges = canonical(edges, ont.same_as, "child", "ancestor").where("child <> ancestor")
    return edges if len(straight) == 1 and not swapped and ont.same_as is None else edges.distinct()


def unbounded(clause: Clause, ont: Ontology) -> bool:
    """Composite and negative clauses are transitive; a single property if it is declared so."""
    return clause.single is None or ont.traits(clause.single).transitive
