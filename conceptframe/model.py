"""Ontologies: named collections of typed, directed edges between terms, with property traits."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Fixed names of the bootstrap vocabulary, with their traits.
SUBCLASS, SUBPROPERTY, DISJOINT, SAME_AS, INVERSE_SUB = "SUBCLASS_OF", "SUBPROPERTY_OF", "DISJOINT_WITH", "SAME_AS", "INV_SUBPROPERTY_OF"
THING, NOTHING = "Thing", "Nothing"


@dataclass(frozen=True)
class Traits:
    symmetric: bool = False
    transitive: bool = False
    functional: bool = False
    inverse_functional: bool = False
    domain: str | None = None
    range: str | None = None


BOOTSTRAP = {
    SUBCLASS: Traits(transitive=True), SUBPROPERTY: Traits(transitive=True), DISJOINT: Traits(symmetric=True),
    SAME_AS: Traits(symmetric=True, transitive=True), INVERSE_SUB: Traits(),
}
REFLEXIVE = frozenset({SUBCLASS, SUBPROPERTY})


@dataclass(frozen=True)
class Ontology:
    """edges(child, relation, ancestor) in set semantics; properties and their rules are small.

    sub_of: (f, g) where f(x, y) implies g(x, y); inverse_sub: (f, g) where f(x, y) implies g(y, x).
    same_as(member, canonical) names one representative for each group of equal individuals.
    acyclic: the edges are known to hold no cycle, which lets one recursive statement answer a query."""

    name: str
    edges: DataFrame
    properties: dict[str, Traits] = field(default_factory=dict)
    sub_of: frozenset[tuple[str, str]] = frozenset()
    inverse_sub: frozenset[tuple[str, str]] = frozenset()
    same_as: DataFrame | None = None
    values: DataFrame | None = None
    aliases: dict[str, str] = field(default_factory=dict)
    acyclic: bool = False

    @property
    def spark(self) -> SparkSession:
        return self.edges.sparkSession

    def traits(self, name: str) -> Traits:
        found = self.properties.get(name) or BOOTSTRAP.get(name)
        if found is None:
            raise KeyError(f"ontology {self.name} has no property {name}")
        return found

    def define_relation(self, name: str, expression: str) -> Ontology:
        """A virtual relation: a name for an expression."""
        if name in self.properties or name in BOOTSTRAP:
            raise ValueError(f"{name} is a property already")
        return replace(self, aliases=self.aliases | {name: expression})

    def with_edges(self, edges: DataFrame, **changes) -> Ontology:
        return replace(self, edges=edges, **changes)

    def terms(self) -> DataFrame:
        return self.edges.select(F.col("child").alias("term")).union(self.edges.select("ancestor")).distinct()


def escape_label(label):
    """A label inside a path text: backslash and slash are escaped."""
    return F.replace(F.replace(label, F.lit("\\"), F.lit("\\\\")), F.lit("/"), F.lit("\\/"))


def path_text(path):
    """Labels from the ancestor down to the child, joined by slashes."""
    return F.array_join(F.transform(path, escape_label), "/")


def merge_ontologies(name: str, first: Ontology, second: Ontology, links: DataFrame | None = None, link_relation: str = "EQV") -> Ontology:
    """The union of two ontologies, with links(a, b) as symmetric, transitive edges between them."""
    edges = first.edges.unionByName(second.edges)
    properties = first.properties | second.properties
    if links is not None:
        edges = edges.unionByName(links.select(F.col("a").alias("child"), F.lit(link_relation).alias("relation"), F.col("b").alias("ancestor")))
        properties = properties | {link_relation: Traits(symmetric=True, transitive=True)}
    return Ontology(name, edges.distinct(), properties, first.sub_of | second.sub_of, first.inverse_sub | second.inverse_sub, aliases=first.aliases | second.aliases)
