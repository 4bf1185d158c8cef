"""Stored ontologies: six system tables, in one set for all ontologies or in one set for each.

ontologies(name, owner, version, n_terms, n_edges), terms(term, kind), properties(property, traits, domain,
range, expression of an alias), restrictions(class_name, property, min_card, max_card, some_from, all_from),
relationships(child, relation, ancestor, origin), and property values (term, property, typed columns). In
the shared layout each is a parquet table with a part for every ontology, so that a query of one ontology
reads its part only; relationships are parted by relation too, as traversals ask for few of them. The
bootstrap vocabulary is an ontology of its own. Only `visible` is meant for users."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from conceptframe.model import BOOTSTRAP, INVERSE_SUB, NOTHING, SAME_AS, SUBPROPERTY, THING, Ontology, Traits

LAYOUTS = ("shared", "per_ontology")
BOOT = "bootstrap"
_FLAGS = ("symmetric", "transitive", "functional", "inverse_functional")
_PROPERTY = "property string, symmetric boolean, transitive boolean, functional boolean, inverse_functional boolean, domain string, range string, expression string"
_RESTRICTION = "class_name string, property string, min_card int, max_card int, some_from string, all_from string"
_VALUE = "term string, property string, v_long long, v_double double, v_string string"
_EDGE = "child string, relation string, ancestor string, origin string"


def _place(path: str, table: str, name: str, layout: str) -> str:
    if layout not in LAYOUTS:
        raise ValueError(f"layout {layout}; one of {LAYOUTS}")
    return f"{path}/{table}/ontology={name}" if layout == "shared" else f"{path}/{name}/{table}"


def bootstrap(spark: SparkSession) -> Ontology:
    """The bootstrap vocabulary: its classes and the meta relations with their traits."""
    return Ontology(BOOT, spark.createDataFrame([(NOTHING, "SUBCLASS_OF", THING)], "child string, relation string, ancestor string"), dict(BOOTSTRAP))


def save(ont: Ontology, path: str, layout: str = "shared", owner: str = "", version: int = 1, restrictions: DataFrame | None = None) -> None:
    """Write an ontology's part of the system tables; an older version of it is replaced."""
    spark = ont.spark

    def put(df: DataFrame, table: str, by: str | None = None) -> None:
        writer = df.write.mode("overwrite")
        (writer.partitionBy(by) if by else writer).parquet(_place(path, table, ont.name, layout))

    rules = [(f, r, g, "asserted") for pairs, r in ((ont.sub_of, SUBPROPERTY), (ont.inverse_sub, INVERSE_SUB)) for f, g in sorted(pairs)]
    edges = ont.edges.where(~F.col("relation").isin(SUBPROPERTY, INVERSE_SUB, SAME_AS)).select("child", "relation", "ancestor", F.lit("asserted").alias("origin")).unionByName(spark.createDataFrame(rules, _EDGE))
    if ont.same_as is not None:
        edges = edges.unionByName(ont.same_as.select(F.col("member").alias("child"), F.lit(SAME_AS).alias("relation"), F.col("canonical").alias("ancestor"), F.lit("inferred").alias("origin")))
    put(edges.repartition("relation").sortWithinPartitions("relation", "ancestor", "child"), "relationships", "relation")
    properties = [(n, *(getattr(t, k) for k in _FLAGS), t.domain, t.range, None) for n, t in sorted(ont.properties.items())] + [(n, *[None] * 6, e) for n, e in sorted(ont.aliases.items())]
    put(spark.createDataFrame(properties, _PROPERTY), "properties")
    named = spark.createDataFrame([(n, "property") for n in sorted(ont.properties)] + [(ont.name, "ontology")], "term string, kind string")
    above = ont.edges.select(F.col("ancestor").alias("term")).distinct().withColumn("kind", F.lit("class"))
    leaves = ont.terms().join(above, "term", "left_anti").withColumn("kind", F.lit("individual"))
    put(above.unionByName(leaves).unionByName(named), "terms")
    put(restrictions.select(*[c.split()[0] for c in _RESTRICTION.split(", ")]) if restrictions is not None else spark.createDataFrame([], _RESTRICTION), "restrictions")
    columns = [c.split() for c in _VALUE.split(", ")]
    put(ont.values.select(*[F.col(c) if c in ont.values.columns else F.lit(None).cast(t).alias(c) for c, t in columns]) if ont.values is not None else spark.createDataFrame([], _VALUE), "values")
    sizes = ont.edges.agg(F.count("*").alias("n_edges")).join(F.broadcast(ont.terms().agg(F.count("*").alias("n_terms"))))
    put(sizes.select(F.lit(owner).alias("owner"), F.lit(version).cast("long").alias("version"), F.lit(ont.acyclic).alias("acyclic"), "n_terms", "n_edges"), "ontologies")


def save_all(path: str, *ontologies: Ontology, layout: str = "shared") -> None:
    """Write ontologies, and the bootstrap vocabulary beside them."""
    for ont in (bootstrap(ontologies[0].spark), *ontologies):
        save(ont, path, layout)


def relationships(spark: SparkSession, path: str, name: str, layout: str = "shared") -> DataFrame:
    return spark.read.schema(_EDGE).option("basePath", _place(path, "relationships", name, layout)).parquet(_place(path, "relationships", name, layout))


def load(spark: SparkSession, path: str, name: str, layout: str = "shared") -> Ontology:
    """A stored ontology. Its edges are a scan that a traversal's filter on relations prunes to their parts;
    what is collected is its properties and their rules."""
    rows = spark.read.schema(_PROPERTY).parquet(_place(path, "properties", name, layout)).collect()
    traits = {r.property: Traits(**{k: getattr(r, k) for k in _FLAGS}, domain=r.domain, range=r.range) for r in rows if r.expression is None}
    every = relationships(spark, path, name, layout)
    rules = every.where(F.col("relation").isin(SUBPROPERTY, INVERSE_SUB)).collect()
    pairs = {k: frozenset((r.child, r.ancestor) for r in rules if r.relation == k) for k in (SUBPROPERTY, INVERSE_SUB)}
    same = every.where((F.col("relation") == SAME_AS) & (F.col("origin") == "inferred")).select(F.col("child").alias("member"), F.col("ancestor").alias("canonical"))
    head = spark.read.parquet(_place(path, "ontologies", name, layout)).first()
    return Ontology(
        name, every.where(~F.col("relation").isin(SUBPROPERTY, INVERSE_SUB, SAME_AS)).select("child", "relation", "ancestor"), traits, pairs[SUBPROPERTY], pairs[INVERSE_SUB],
        None if same.isEmpty() else same, spark.read.schema(_VALUE).parquet(_place(path, "values", name, layout)), {r.property: r.expression for r in rows if r.expression is not None}, head.acyclic,
    )


def system_table(spark: SparkSession, path: str, table: str) -> DataFrame:
    """One system table of the shared layout, over all ontologies."""
    return spark.read.option("basePath", f"{path}/{table}").parquet(f"{path}/{table}")


def visible(spark: SparkSession, path: str) -> DataFrame:
    """The public part of the catalogue."""
    return system_table(spark, path, "ontologies").select(F.col("ontology").alias("name"), "owner", "version", "n_terms", "n_edges")
