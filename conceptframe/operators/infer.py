"""Facts derived once, when an ontology is loaded."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from conceptframe.functions.runtime import materialize
from conceptframe.model import BOOTSTRAP, DISJOINT, SAME_AS, Ontology
from conceptframe.plans.components import connected_components
from conceptframe.plans.edges import canonical, compose_rules, contributors


def infer_subproperties(ont: Ontology) -> DataFrame:
    """sub, super, parity (0 same direction, 1 inverse): all compositions, and every property itself."""
    symmetric = {(n, n) for n, t in ont.properties.items() if t.symmetric}
    rules = compose_rules(ont.sub_of, set(ont.inverse_sub) | symmetric) | {(n, n, 0) for n in ont.properties}
    return ont.spark.createDataFrame(sorted(rules), "sub string, super string, parity int")


def declare_inverse(ont: Ontology, first: str, second: str) -> Ontology:
    """Inverse properties imply each other with swapped ends."""
    return replace(ont, inverse_sub=ont.inverse_sub | {(first, second), (second, first)})


def expand_property(ont: Ontology, name: str) -> DataFrame:
    """(child, ancestor): all facts of a property, by subproperties and by inverses."""
    ways = contributors(ont, [name])[name]
    straight, swapped = [f for f, p in ways if not p], [f for f, p in ways if p]
    facts = ont.edges.where(F.col("relation").isin(straight)).select("child", "ancestor")
    if swapped:
        facts = facts.union(ont.edges.where(F.col("relation").isin(swapped)).select("ancestor", "child"))
    return facts.distinct()


def infer_same_as(ont: Ontology, max_rounds: int = 20) -> Ontology:
    """Same-as groups by functional and inverse functional properties, to a fixed point. Members of a
    group are linked to its least member, never to each other; no group is collected."""
    functional = [n for n, t in ont.properties.items() if t.functional]
    inverse = [n for n, t in ont.properties.items() if t.inverse_functional]
    facts = [expand_property(ont, n).select(F.lit(n).alias("p"), F.col("child").alias("s"), F.col("ancestor").alias("o")) for n in functional + inverse]
    stated = ont.edges.where(F.col("relation") == SAME_AS).select(F.col("child").alias("a"), F.col("ancestor").alias("b"))
    if not facts:
        rows = None
    else:
        rows = facts[0]
        for f in facts[1:]:
            rows = rows.union(f)
        rows = materialize(rows.distinct(), "facts")
    same, mark = None, None
    for _ in range(max_rounds):
        links = stated
        if rows is not None:
            now = canonical(rows, same, "s", "o")
            if functional:
                links = links.union(_star(now.where(F.col("p").isin(functional)), ["p", "s"], "o"))
            if inverse:
                links = links.union(_star(now.where(F.col("p").isin(inverse)), ["p", "o"], "s"))
        if same is not None:
            links = links.union(same.select(F.col("member"), F.col("canonical")))
        same = materialize(connected_components(links.where("a <> b")).select(F.col("node").alias("member"), F.col("component").alias("canonical")), "same")
        count = same.agg(F.count("*"), F.countDistinct("canonical")).first()
        if count == mark:
            return replace(ont, same_as=same)
        mark = count
    raise RuntimeError("same-as did not settle")


def _star(rows: DataFrame, key: list[str], member: str) -> DataFrame:
    least = rows.groupBy(*key).agg(F.min(member).alias("b"), F.max(member).alias("most")).where("b <> most").drop("most")
    return rows.join(least, key).select(F.col(member).alias("a"), "b").distinct()


def check_disjoint(ont: Ontology, rel: str = "IS_A") -> DataFrame:
    """Terms below two classes that are declared disjoint."""
    from conceptframe.operators.expand import closure_rows

    up = closure_rows(ont, None, rel, None).select("child", "ancestor")
    d = ont.edges.where(F.col("relation") == DISJOINT).select(F.least("child", "ancestor").alias("c1"), F.greatest("child", "ancestor").alias("c2")).distinct()
    a, b = up.select("child", F.col("ancestor").alias("c1")), up.select("child", F.col("ancestor").alias("c2"))
    return d.join(a, "c1").join(b, ["child", "c2"]).select("child", "c1", "c2").distinct()


def validate_profile(ont: Ontology) -> None:
    """Refuses what the decidable profiles exclude: a transitive property with a functional trait, and
    edges or rules of undeclared properties."""
    for n, t in ont.properties.items():
        if t.transitive and (t.functional or t.inverse_functional):
            raise ValueError(f"{n} is transitive and functional")
    known = set(ont.properties) | set(BOOTSTRAP)
    unknown = {n for pair in ont.sub_of | ont.inverse_sub for n in pair} - known
    unknown |= {r[0] for r in ont.edges.select("relation").distinct().where(~F.col("relation").isin(sorted(known))).limit(10).collect()}
    if unknown:
        raise ValueError(f"undeclared properties: {sorted(unknown)}")


def class_members(ont: Ontology, op: str, operands: list[str], rel: str = "IS_A") -> DataFrame:
    """Terms of an anonymous class: union, intersection, complement or enumeration of classes."""
    from conceptframe.operators.expand import closure_rows

    if op == "one_of":
        return ont.spark.createDataFrame([(o,) for o in operands], "term string")
    sets = [closure_rows(ont, None, rel, o).select(F.col("child").alias("term")).distinct() for o in operands]
    if op == "complement":
        return ont.terms().join(sets[0], "term", "left_anti")
    out = sets[0]
    for s in sets[1:]:
        out = out.union(s).distinct() if op == "union" else out.intersect(s)
    return out
