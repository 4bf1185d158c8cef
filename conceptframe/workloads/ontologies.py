"""Ontologies derived from the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from conceptframe.model import Ontology, Traits


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def named(prefix: str, column) -> F.Column:
    return F.concat(F.lit(prefix), column.cast("string"))


def _edges(rows: DataFrame, relation: str, child, ancestor) -> DataFrame:
    return rows.select(child.alias("child"), F.lit(relation).alias("relation"), ancestor.alias("ancestor"))


def _union(*parts: DataFrame) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


TREE = Traits(transitive=True)


def catalogue(spark: SparkSession, sf_dir: str) -> Ontology:
    part = table(spark, sf_dir, "part").select("p_partkey", "p_name", "p_brand", "p_type", "p_size", "p_retailprice")
    key, name, type_, brand = named("part:", F.col("p_partkey")), named("name:", F.col("p_name")), named("type:", F.col("p_type")), named("brand:", F.col("p_brand"))
    look, kind = named("look:", F.split_part("p_name", F.lit(" "), F.lit(1))), named("kind:", F.split_part("p_name", F.lit(" "), F.lit(2)))
    family = named("family:", F.regexp_extract("p_brand", "#([0-9]+)", 1).cast("int") % 5)
    is_a = [(key, name), (key, type_), (key, brand), (name, look), (name, kind), (look, F.lit("look")), (kind, F.lit("kind")), (type_, F.lit("product")), (brand, family), (family, F.lit("product"))]
    fixed = spark.createDataFrame([("look", "IS_A", "product"), ("kind", "IS_A", "product"), ("family:0", "EQV", "family:3")], "child string, relation string, ancestor string")
    dear = part.groupBy("p_name").agg(F.max(F.struct("p_retailprice", "p_partkey")).alias("m")).select("p_name", "m.*")
    by_kind = Window.partitionBy(F.split_part("p_name", F.lit(" "), F.lit(2))).orderBy(F.desc("p_retailprice"), "p_name")
    dearest = dear.withColumn("rn", F.row_number().over(by_kind)).where("rn = 1")
    edges = _union(*[_edges(part, "IS_A", c, a) for c, a in is_a], fixed, _edges(dear, "PRICIEST", key, name), _edges(dearest, "PRICIEST", name, kind)).distinct()
    values = part.select(key.alias("term"), F.explode(F.array(
        F.struct(F.lit("PRICE").alias("property"), F.lit(None).cast("long").alias("v_long"), F.col("p_retailprice").cast("double").alias("v_double")),
        F.struct(F.lit("SIZE").alias("property"), F.col("p_size").cast("long").alias("v_long"), F.lit(None).cast("double").alias("v_double")))).alias("v")).select("term", "v.*")
    return Ontology("catalogue", edges, {"IS_A": TREE, "EQV": Traits(symmetric=True, transitive=True), "PRICIEST": TREE}, values=values, acyclic=True)


def heap(spark: SparkSession, sf_dir: str) -> Ontology:
    part = table(spark, sf_dir, "part").where("p_partkey > 0")
    edges = part.select(named("node:", F.col("p_partkey")).alias("child"), F.lit("IS_A").alias("relation"), named("node:", F.expr("(p_partkey - 1) div 4")).alias("ancestor"))
    return Ontology("heap", edges.distinct(), {"IS_A": TREE}, acyclic=True)


def heap2(spark: SparkSession, sf_dir: str) -> Ontology:
    part = table(spark, sf_dir, "part").where("p_partkey > 0")
    more = _edges(part.where("p_partkey % 7 = 0"), "IS_A", named("node:", F.col("p_partkey")), named("node:", F.expr("(p_partkey - 1) div 9")))
    return Ontology("heap2", heap(spark, sf_dir).edges.unionByName(more).distinct(), {"IS_A": TREE}, acyclic=True)


def geo(spark: SparkSession, sf_dir: str) -> Ontology:
    nation, region = table(spark, sf_dir, "nation"), table(spark, sf_dir, "region")
    n, r = named("nation:", F.col("n_name")), named("region:", F.col("r_name"))
    customer = table(spark, sf_dir, "customer").join(F.broadcast(nation), F.col("c_nationkey") == F.col("n_nationkey"))
    supplier = table(spark, sf_dir, "supplier").join(F.broadcast(nation), F.col("s_nationkey") == F.col("n_nationkey"))
    near = spark.createDataFrame([(f"region:{a}", "NEAR", "region:MIDDLE EAST") for a in ("AFRICA", "EUROPE", "ASIA")], "child string, relation string, ancestor string")
    edges = _union(
        _edges(customer, "PART_OF", named("customer:", F.col("c_custkey")), n), _edges(supplier, "PART_OF", named("supplier:", F.col("s_suppkey")), n),
        _edges(nation.join(region, F.col("n_regionkey") == F.col("r_regionkey")), "PART_OF", n, r), _edges(region, "PART_OF", r, F.lit("WORLD")), near)
    return Ontology("geo", edges.distinct(), {"PART_OF": TREE, "NEAR": Traits(symmetric=True)}, acyclic=True)


def activity(spark: SparkSession, sf_dir: str) -> Ontology:
    fixed = [("click", "engage"), ("view", "engage"), ("purchase", "convert"), ("signup", "convert"), ("engage", "interaction"), ("convert", "interaction"), ("error", "incident"), ("interaction", "event"), ("incident", "event")]
    is_a = spark.createDataFrame([(a, "IS_A", b) for a, b in fixed], "child string, relation string, ancestor string")
    after = Window.partitionBy("user_id").orderBy("ts", "event_id")
    follows = table(spark, sf_dir, "events").select("event_type", F.lead("event_type").over(after).alias("next")).where("next is not null")
    edges = _union(is_a, _edges(follows, "FOLLOWED_BY", F.col("event_type"), F.col("next"))).distinct()
    return Ontology("activity", edges, {"IS_A": TREE, "FOLLOWED_BY": TREE})


def family(spark: SparkSession, sf_dir: str) -> Ontology:
    part = table(spark, sf_dir, "part").where("p_partkey > 0")
    relation = F.when(F.expr("((p_partkey - 1) div 4) % 2 = 0"), "FATHER_OF").otherwise("MOTHER_OF")
    edges = part.select(named("p", F.expr("(p_partkey - 1) div 4")).alias("child"), relation.alias("relation"), named("p", F.col("p_partkey")).alias("ancestor"))
    names = {n: Traits() for n in ("FATHER_OF", "MOTHER_OF", "PARENT_OF", "HAS_MOTHER")}
    return Ontology("family", edges, names, frozenset({("FATHER_OF", "PARENT_OF"), ("MOTHER_OF", "PARENT_OF")}), frozenset({("HAS_MOTHER", "MOTHER_OF"), ("MOTHER_OF", "HAS_MOTHER")}), acyclic=True)


def trade(spark: SparkSession, sf_dir: str) -> Ontology:
    rows = table(spark, sf_dir, "lineitem").select("l_orderkey", named("supplier:", F.col("l_suppkey")).alias("s"), named("part:", F.col("l_partkey")).alias("p"))
    even, odd = rows.where("l_orderkey % 2 = 0"), rows.where("l_orderkey % 2 <> 0")
    edges = _union(_edges(even, "SUPPLIES", F.col("s"), F.col("p")), _edges(odd, "SUPPLIED_BY", F.col("p"), F.col("s"))).distinct()
    names = {n: Traits() for n in ("SUPPLIES", "SUPPLIED_BY", "HANDLES")}
    return Ontology("trade", edges, names, frozenset({("SUPPLIES", "HANDLES")}), frozenset({("SUPPLIED_BY", "SUPPLIES"), ("SUPPLIES", "SUPPLIED_BY")}))


def twin(spark: SparkSession, sf_dir: str) -> Ontology:
    docs = table(spark, sf_dir, "documents").select(named("doc:", F.col("doc_id")).alias("d"), named("profile:", F.col("doc_id")).alias("p"), F.md5("text").alias("h"))
    edges = _union(_edges(docs, "HAS_DIGEST", F.col("d"), F.col("h")), _edges(docs, "HAS_PROFILE", F.col("d"), F.col("p")))
    return Ontology("twin", edges, {"HAS_DIGEST": Traits(inverse_functional=True), "HAS_PROFILE": Traits(functional=True)}, acyclic=True)


def host(url) -> F.Column:
    return F.lower(F.regexp_extract(url, "^[a-z]+://([^/?#:]*)", 1))


def web(spark: SparkSession, sf_dir: str) -> Ontology:
    hosts = table(spark, sf_dir, "pages").select(host(F.col("url")).alias("h")).distinct()
    parts = hosts.select(F.split("h", r"\.").alias("p")).select("p", F.explode(F.sequence(F.lit(1), F.size("p") - 1)).alias("i"))
    suffix = lambda i: F.array_join(F.slice("p", i, F.size("p")), ".")
    return Ontology("web", _edges(parts, "IS_IN", suffix(F.col("i")), suffix(F.col("i") + 1)).distinct(), {"IS_IN": TREE}, acyclic=True)


def mapping(spark: SparkSession) -> Ontology:
    pairs = [("BUILDING", "LARGE"), ("AUTOMOBILE", "STANDARD"), ("MACHINERY", "MEDIUM"), ("HOUSEHOLD", "SMALL"), ("FURNITURE", "ECONOMY")]
    edges = spark.createDataFrame([(f"seg:{a}", "EQV", f"type:{b}") for a, b in pairs], "child string, relation string, ancestor string")
    return Ontology("mapping", edges, {"EQV": Traits(symmetric=True, transitive=True)})


def case_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lineitem with a diagnosis: a descendant of node:5 where l_orderkey % 10 = 3, else another node."""
    from conceptframe.operators.expand import closure_rows

    below = closure_rows(heap(spark, sf_dir), None, "IS_A", "node:5").select(F.col("child").alias("node"))
    nodes = table(spark, sf_dir, "part").select("p_partkey", named("node:", F.col("p_partkey")).alias("node"))
    split = nodes.join(below.withColumn("hit", F.lit(1)), "node", "left").where("node <> 'node:5'").select("node", "p_partkey", F.coalesce("hit", F.lit(0)).alias("hit"))
    ranked = split.withColumn("rank", F.row_number().over(Window.partitionBy("hit").orderBy("p_partkey"))).withColumn("n", F.count("*").over(Window.partitionBy("hit")))
    sizes = ranked.groupBy("hit").agg(F.max("n").alias("n"))
    items = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_linenumber", (F.col("l_orderkey") % 10 == 3).cast("int").alias("hit"))
    placed = items.join(F.broadcast(sizes), "hit").withColumn("rank", 1 + F.col("l_partkey") % F.col("n"))
    return placed.join(ranked.select("hit", "rank", "node"), ["hit", "rank"]).select("l_orderkey", "l_partkey", "l_linenumber", F.col("node").alias("diagnosis"))


def load_now(ont: Ontology) -> Ontology:
    """The ontology with its edges written once, as a stored one has them."""
    from conceptframe.functions.runtime import materialize

    return ont.with_edges(materialize(ont.edges, "edges"))
