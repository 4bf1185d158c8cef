"""The experiment and application workloads on the given tables, one query each."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from conceptframe.functions.runtime import materialize, scratch_path
from conceptframe.functions.sqlfront import register_rel_clauses, register_table_function, sem_sql
from conceptframe.model import Ontology, Traits, merge_ontologies
from conceptframe.operators import baselines, infer, measures
from conceptframe.operators.expand import closure_rows, term_values
from conceptframe.operators.match import MatchFrame, combine, rank_by_distance, sem_flag, sem_match, sem_match_cols
from conceptframe.operators.store import ClosureStore, TermIndex
from conceptframe.sources import loaders, stored
from conceptframe.streaming import match_stream
from conceptframe.workloads import ontologies as o
from conceptframe.workloads.ontologies import named, table

IS_A_OR_EQV = "IS_A OR EQV"


def _parts(spark, sf):
    return table(spark, sf, "part").select("p_partkey", "p_size", named("part:", F.col("p_partkey")).alias("term"))


def _keys(df):
    return df.select("p_partkey")


def w01_equality_gap(spark, sf):
    return baselines.equality(table(spark, sf, "part"), "p_name", "gear").agg(F.count("*").alias("n"))


def w02_match_simple(spark, sf):
    return _keys(sem_match(_parts(spark, sf), "term", "IS_A", "kind:gear", o.catalogue(spark, sf)))


def _items_of_family(spark, sf, mode="auto"):
    parts = sem_match(_parts(spark, sf), "term", IS_A_OR_EQV, "family:0", o.catalogue(spark, sf), mode=mode)
    return table(spark, sf, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey").join(parts, F.col("l_partkey") == F.col("p_partkey"))


def _by_supplier(rows):
    return rows.groupBy("l_suppkey").agg(F.count("*").alias("n"))


def w03_match_join_or(spark, sf):
    return _by_supplier(_items_of_family(spark, sf))


def w04_match_extra_filter(spark, sf):
    return _by_supplier(_items_of_family(spark, sf).where("p_size <= 10"))


def w05_order_by_distance(spark, sf):
    m = MatchFrame(_parts(spark, sf)).match("term", "IS_A", "product", o.catalogue(spark, sf), 1)
    return m.df.select("p_partkey", m.match_distance(1).alias("distance"), m.match_path(1).alias("path")).orderBy("distance", "p_partkey").limit(50)


def w05b_distance_by_index(spark, sf):
    """The same through closure table, path table and term index: the measures come from the stored rows."""
    store = ClosureStore.build(o.catalogue(spark, sf), ["IS_A"], with_paths=True)
    index = TermIndex.create(f"{sf}/part.parquet", "p_partkey", spark, "part:")
    m = MatchFrame(table(spark, sf, "part")).match("p_partkey", "IS_A", "product", store.ont, 1, store=store, index=index)
    return m.df.select("p_partkey", m.match_distance(1).alias("distance"), m.match_path(1).alias("path")).orderBy("distance", "p_partkey").limit(50)


def w06_paths(spark, sf):
    m = MatchFrame(_parts(spark, sf)).match("term", "IS_A", "product", o.catalogue(spark, sf), 7, measures="all")
    return m.df.select(
        "p_partkey", m.match_distance(7).alias("distance"), m.match_path(7).alias("path"), F.array_join(F.transform(m.match_distance_all(7), lambda x: x.cast("string")), ",").alias("distances"), F.array_join(m.match_path_all(7), " | ").alias("paths")
    )


def w07_and(spark, sf):
    return closure_rows(o.catalogue(spark, sf), None, "IS_A AND PRICIEST", "kind:gear").select("child", "distance")


def w08_not(spark, sf):
    return _keys(sem_match(_parts(spark, sf), "term", "NOT EQV", "family:0", o.catalogue(spark, sf)))


def w09_cnf(spark, sf):
    return closure_rows(o.catalogue(spark, sf), None, "IS_A OR (EQV AND PRICIEST)", "family:0").select("child", "distance")


def w10_zero(spark, sf):
    return _keys(sem_match(_parts(spark, sf), "term", "IS_A", "kind:gear", o.catalogue(spark, sf), expect=0))


def _combined(how):
    def query(spark, sf):
        parts, ont = _parts(spark, sf), o.catalogue(spark, sf)
        return combine(how, _keys(sem_match(parts, "term", "IS_A", "look:red", ont)), _keys(sem_match(parts, "term", "IS_A", "kind:gear", ont)))

    return query


def w14_in_subquery(spark, sf):
    table(spark, sf, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", named("part:", F.col("l_partkey")).alias("item")).createOrReplaceTempView("items_w14")
    text = f"select l_suppkey, count(*) as n from items_w14 where sem_match(item, '{IS_A_OR_EQV}', 'family:0', 'catalogue') = 1 group by l_suppkey"
    return sem_sql(spark, text, {"catalogue": o.catalogue(spark, sf)})


def _rows(df):
    return df.select("child", "relation", "ancestor", "distance")


def _geo(term1=None, rel=None, term2=None, **kw):
    return lambda spark, sf: _rows(closure_rows(o.geo(spark, sf), term1, rel, term2, **kw))


def w17_expand_meet(spark, sf):
    return closure_rows(o.geo(spark, sf), "supplier:1", "PART_OF", "WORLD", paths="all")


def w22_expand_everything(spark, sf):
    return _rows(closure_rows(o.geo(spark, sf))).groupBy("relation").agg(F.count("*").alias("n"), F.sum("distance").alias("total"))


def w23_closure_table(spark, sf):
    store = ClosureStore.build(o.catalogue(spark, sf), ["IS_A"])
    return store.relation("IS_A").select("root", "term", "distance")


def _closure_by(strategy):
    def query(spark, sf):
        return ClosureStore.build(o.heap2(spark, sf), ["IS_A"], strategy).relation("IS_A").groupBy("root").agg(F.count("*").alias("n"), F.sum("distance").alias("total"))

    return query


def _index(spark, sf):
    return TermIndex.create(f"{sf}/lineitem.parquet", "l_partkey", spark, "part:")


def w24_term_index(spark, sf):
    return _index(spark, sf).rows().groupBy("term").agg(F.count("*").alias("n"))


def _index_match(index, spark, sf):
    store = ClosureStore.build(o.catalogue(spark, sf), ["IS_A"])
    hits = index.match(table(spark, sf, "lineitem"), store.lookup("IS_A", "kind:gear").select("term", "distance"))
    return hits.groupBy("l_suppkey").agg(F.count("*").alias("n"), F.min("distance").alias("nearest"))


def w25_index_match(spark, sf):
    return _index_match(_index(spark, sf), spark, sf)


def w26_index_append(spark, sf):
    index = TermIndex(spark, "l_partkey", scratch_path(spark, "index"))
    index.prefix = "part:"
    index.append(f"{sf}/lineitem.parquet", "l_orderkey % 10 <> 0")
    index.append(f"{sf}/lineitem.parquet", "l_orderkey % 10 = 0")
    return index.rows().groupBy("term").agg(F.count("*").alias("n"))


def w27_index_delete(spark, sf):
    index = _index(spark, sf)
    index.remove(f"{sf}/lineitem.parquet", "l_orderkey % 10 = 0")
    index.compact()
    return _index_match(index, spark, sf)


def _heap_change(spark, sf, **kind):
    store = ClosureStore.build(o.heap(spark, sf), ["IS_A"])
    part = table(spark, sf, "part")
    if "insert" in kind:
        rows = part.where("p_partkey > 30 and p_partkey % 97 = 0").select(named("node:", F.col("p_partkey")).alias("child"), named("node:", F.expr("p_partkey div 16")).alias("ancestor"))
        store.apply("IS_A", inserts=rows)
    else:
        rows = part.where("p_partkey > 0 and p_partkey % 29 = 0").select(named("node:", F.col("p_partkey")).alias("child"), named("node:", F.expr("(p_partkey - 1) div 4")).alias("ancestor"))
        store.apply("IS_A", deletes=rows)
    return store.relation("IS_A").groupBy("root").agg(F.count("*").alias("n"), F.sum("distance").alias("total"))


def w28_closure_insert(spark, sf):
    return _heap_change(spark, sf, insert=True)


def w29_closure_delete(spark, sf):
    return _heap_change(spark, sf)


def _node(column: str):
    return named("node:", F.expr(column))


def _heap_inserts(spark, sf):
    return table(spark, sf, "part").where("p_partkey > 30 and p_partkey % 97 = 0").select(_node("p_partkey").alias("child"), _node("p_partkey div 16").alias("ancestor"))


def w28b_onehop_insert(spark, sf):
    """Upkeep of one-hop clauses, one of them through its subproperties."""
    ont = o.family(spark, sf)
    store = ClosureStore.build(ont, ["FATHER_OF", "PARENT_OF"])
    new = table(spark, sf, "part").where("p_partkey > 30 and p_partkey % 97 = 0").select(named("p", F.expr("p_partkey div 16")).alias("child"), F.lit("FATHER_OF").alias("relation"), named("p", F.col("p_partkey")).alias("ancestor"))
    store.apply(inserts=new, rebuild_share=1.0)
    parts = [store.relation(r).select(F.lit(r).alias("relation"), "root", "term", "distance") for r in ("FATHER_OF", "PARENT_OF")]
    return parts[0].union(parts[1])


def w28c_partial_insert(spark, sf):
    """Upkeep of a store that holds some roots only: what lies below a new edge isn't stored anywhere."""
    roots = spark.createDataFrame([(r,) for r in ("node:0", "node:5", "node:21")], "root string")
    store = ClosureStore.build(o.heap(spark, sf), ["IS_A"], roots=roots)
    store.apply("IS_A", inserts=_heap_inserts(spark, sf), rebuild_share=1.0)
    return store.relation("IS_A").select("root", "term", "distance")


def w29b_symmetric_delete(spark, sf):
    store = ClosureStore.build(o.geo(spark, sf), ["NEAR", "NEAR OR PART_OF"])
    store.apply("NEAR", deletes=spark.createDataFrame([("region:ASIA", "region:MIDDLE EAST")], "child string, ancestor string"), rebuild_share=9.0)
    mixed = store.relation("NEAR OR PART_OF").where("root = 'region:MIDDLE EAST' and term like 'region:%'")
    return store.relation("NEAR").select(F.lit("NEAR").alias("relation"), "root", "term", "distance").union(mixed.select(F.lit("both").alias("relation"), "root", "term", "distance"))


def w29c_closure_update(spark, sf):
    store = ClosureStore.build(o.heap(spark, sf), ["IS_A"], with_paths=True)
    part = table(spark, sf, "part").where("p_partkey > 30 and p_partkey % 89 = 0")
    store.apply("IS_A", updates=part.select(_node("p_partkey").alias("child"), _node("(p_partkey - 1) div 4").alias("ancestor"), _node("p_partkey div 16").alias("new_ancestor")), rebuild_share=1.0)
    rows = store.read("IS_A", with_path=True)
    return rows.groupBy("root").agg(F.count("*").alias("n"), F.sum("distance").alias("total"), F.sum((F.size("path") - 1).cast("long")).alias("edges_of_paths"))


def w30_partial_closure(spark, sf):
    ont = o.catalogue(spark, sf)
    asked = table(spark, sf, "lineitem").join(table(spark, sf, "part"), F.col("l_partkey") == F.col("p_partkey")).select(named("kind:", F.split_part("p_name", F.lit(" "), F.lit(2))).alias("root"))
    sizes = closure_rows(ont, None, "IS_A").groupBy(F.col("ancestor").alias("root")).agg(F.count("*").alias("n_rows"))
    roots = materialize(ClosureStore.advise(asked, sizes, 1200), "advice")
    store = ClosureStore.build(ont, ["IS_A"], roots=roots.select("root"))
    return store.relation("IS_A").groupBy("root").agg(F.count("*").alias("n"))


def w31_cycle(spark, sf):
    return _rows(closure_rows(o.activity(spark, sf), None, "FOLLOWED_BY"))


def w32_nontransitive(spark, sf):
    return _rows(closure_rows(o.family(spark, sf), None, "FATHER_OF"))


def w32b_composite_transitive(spark, sf):
    return _rows(closure_rows(o.family(spark, sf), "p1", "FATHER_OF OR MOTHER_OF"))


def w33_subproperty_inverse(spark, sf):
    return infer.expand_property(o.trade(spark, sf), "HANDLES").select(F.col("child").alias("supplier"), F.col("ancestor").alias("part"))


LATTICE_SUB, LATTICE_INVERSE = {("f", "g"), ("h", "k")}, {("g", "h"), ("k", "m")}


def w34_inverse_rules(spark, sf):
    names = {n: Traits() for n in "fghkm"}
    empty = spark.createDataFrame([], "child string, relation string, ancestor string")
    return infer.infer_subproperties(Ontology("lattice", empty, names, frozenset(LATTICE_SUB), frozenset(LATTICE_INVERSE)))


def w35_same_as_inverse_functional(spark, sf):
    ont = o.twin(spark, sf)
    only = Ontology("twin", ont.edges, {"HAS_DIGEST": Traits(inverse_functional=True)})
    return infer.infer_same_as(only).same_as


def w36_same_as_functional(spark, sf):
    return infer.infer_same_as(o.twin(spark, sf)).same_as.where("member like 'profile:%'")


def w37_same_as_match(spark, sf):
    """Documents that are equal to one from which something is derived stand below its class too."""
    twin = infer.infer_same_as(o.twin(spark, sf))
    docs = table(spark, sf, "documents").select("doc_id", named("doc:", F.col("doc_id")).alias("term"))
    typed = docs.where("doc_id % 3 = 0").select(F.col("term").alias("child"), F.lit("IS_A").alias("relation"), F.lit("third").alias("ancestor"))
    ont = Ontology("copies", typed, {"IS_A": o.TREE}, same_as=twin.same_as, acyclic=True)
    return sem_match(docs, "term", "IS_A", "third", ont).select("doc_id")


SWEEP = [f"node:{k}" for k in (0, 1, 5, 21, 22, 85)]


def w38_exp_expand_sweep(spark, sf):
    """The table operator answered from the precomputed closure: one lookup for all roots."""
    store = ClosureStore.build(o.heap(spark, sf), ["IS_A"])
    return closure_rows(store.ont, None, "IS_A", store=store).where(F.col("ancestor").isin(SWEEP)).groupBy(F.col("ancestor").alias("root")).agg(F.count("*").alias("n"))


def w38b_exp_expand_traverse(spark, sf):
    counts = [closure_rows(o.heap(spark, sf), None, "IS_A", r).agg(F.count("*").alias("n")).select(F.lit(r).alias("root"), "n") for r in SWEEP]
    return reduce(DataFrame.union, counts).where("n > 0")


def cases(spark, sf) -> str:
    path = scratch_path(spark, "cases")
    o.case_rows(spark, sf).write.parquet(path)
    return path


def _exp_match(mode):
    def query(spark, sf):
        ont, path = o.heap(spark, sf), cases(spark, sf)
        store = ClosureStore.build(ont, ["IS_A"]) if mode in ("closure_probe", "index") else None
        index = TermIndex.create(path, "diagnosis", spark) if mode == "index" else None
        parts = []
        for share in (10, 50, 100):
            rows = spark.read.parquet(path).where(F.col("l_orderkey") % 100 < share)
            hits = sem_match(rows, "diagnosis", "IS_A", "node:5", ont, mode=mode, store=store, index=index)
            parts.append(hits.agg(F.count("*").alias("n")).select(F.lit(share).alias("share"), "n"))
        return reduce(DataFrame.union, parts)

    return query


def w40_activity_pair(spark, sf):
    rows = table(spark, sf, "orders").join(table(spark, sf, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey")).select(
        "o_custkey", "l_returnflag", named("part:", F.col("l_partkey")).alias("item"), named("supplier:", F.col("l_suppkey")).alias("from_whom")
    )
    x = sem_match(rows.where("l_returnflag = 'R'"), "item", "IS_A", "kind:gear", o.catalogue(spark, sf)).groupBy("o_custkey").agg(F.count("*").alias("n_x"))
    y = sem_match(rows.where("l_returnflag = 'A'"), "from_whom", "PART_OF", "region:ASIA", o.geo(spark, sf)).groupBy("o_custkey").agg(F.count("*").alias("n_y"))
    # pairs of rows of one customer are counted by their product, not listed
    return x.join(y, "o_custkey").select("o_custkey", (F.col("n_x") * F.col("n_y")).alias("n_pairs"))


def w41_supply_mapping(spark, sf):
    segments = table(spark, sf, "customer").groupBy("c_mktsegment").agg(F.count("*").alias("n_customers")).withColumn("segment", named("seg:", F.col("c_mktsegment")))
    types = table(spark, sf, "part").groupBy("p_type").agg(F.count("*").alias("n_parts")).withColumn("kind", named("type:", F.col("p_type")))
    return sem_match_cols(segments, "segment", "EQV", types, "kind", o.mapping(spark)).select("c_mktsegment", "p_type", "n_customers", "n_parts")


def w41b_merged_ontologies(spark, sf):
    merged = merge_ontologies("both", o.catalogue(spark, sf), o.mapping(spark))
    return closure_rows(merged, None, IS_A_OR_EQV, "seg:BUILDING").select("child").distinct()


def w42_path_table(spark, sf):
    return baselines.path_table(o.catalogue(spark, sf), "IS_A", "kind:gear")


def w43_graph_term_lookup(spark, sf):
    return closure_rows(o.catalogue(spark, sf), None, "IS_A", "kind:gear").select(F.col("child").alias("term"))


def w44_request_match(spark, sf):
    events = table(spark, sf, "events").select("event_id", "event_type")
    m = MatchFrame(events).match("event_type", "IS_A", "interaction", o.activity(spark, sf), 3, measures="none")
    return m.df.groupBy("event_type", m.match_distance(3).alias("distance")).agg(F.count("*").alias("n"))


def w45_geo_rollup(spark, sf):
    spend = table(spark, sf, "orders").groupBy("o_custkey").agg(F.sum(F.round(F.col("o_totalprice") * 100).cast("long")).alias("cents"))
    above = closure_rows(o.geo(spark, sf), None, "PART_OF").where("child like 'customer:%'")
    return spend.join(above, named("customer:", F.col("o_custkey")) == F.col("child")).groupBy("ancestor").agg(F.sum("cents").alias("cents"), F.count("*").alias("n"))


def w46_host_tree(spark, sf):
    pages = table(spark, sf, "pages").select("page_id", o.host(F.col("url")).alias("host"))
    above = closure_rows(o.web(spark, sf), None, "IS_IN").select("child", "ancestor")
    return pages.join(above, F.col("host") == F.col("child")).groupBy("ancestor").agg(F.count("*").alias("n"))


def w47_property_values(spark, sf):
    ont = o.catalogue(spark, sf)
    below = closure_rows(ont, None, "IS_A", "kind:gear").select(F.col("child").alias("term"))
    return term_values(ont, prop="SIZE").join(below, "term", "left_semi").select("term", F.col("v_long").alias("size"))


def w48_owl_roundtrip(spark, sf):
    """geo as documents of the standard vocabulary, read back with the traits of its properties."""
    ont = o.geo(spark, sf)
    triples = loaders.document_triples(loaders.to_owl_xml(ont))
    return loaders.load_owl(triples, "again", names={loaders.HERE + p: p for p in ont.properties})[0].edges


def w49_catalog(spark, sf):
    return loaders.catalog(o.catalogue(spark, sf), o.geo(spark, sf), o.heap(spark, sf))


def w50_stream_match(spark, sf):
    source = table(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    path = scratch_path(spark, "events")
    source.repartitionByRange(4, "event_id").write.parquet(path)
    stream = spark.readStream.schema(source.schema).option("maxFilesPerTrigger", 1).parquet(path)
    matched = match_stream.match_stream(stream, "event_type", "IS_A", "interaction", o.activity(spark, sf))
    out = scratch_path(spark, "matched")
    query = matched.select("event_id", "event_type", "distance").writeStream.format("parquet").option("path", out).option("checkpointLocation", scratch_path(spark, "progress")).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema("event_id long, event_type string, distance int").parquet(out)


def _event_files(spark, sf, rows=None) -> tuple[str, object]:
    source = table(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    path = scratch_path(spark, "events")
    (source if rows is None else rows(source)).repartitionByRange(4, "event_id").sortWithinPartitions("event_id").write.parquet(path)
    return path, source.schema


def _stream(spark, place, at_once: int = 1):
    """Files come in no certain order, so what must not be late is read at once."""
    return spark.readStream.schema(place[1]).option("maxFilesPerTrigger", at_once).parquet(place[0])


def _run(spark, frame, mode: str, keep=None):
    """Run a stream over what is there and return its result table."""
    out = scratch_path(spark, "stream")

    def write(batch, _id):
        batch.write.mode("overwrite" if mode == "complete" else "append").parquet(out)

    frame.writeStream.outputMode(mode).foreachBatch(keep or write).option("checkpointLocation", scratch_path(spark, "progress")).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(frame.schema).parquet(out) if keep is None else None


def w61_stream_windows(spark, sf):
    matched = match_stream.match_stream(_stream(spark, _event_files(spark, sf)), "event_type", "IS_A", "interaction", o.activity(spark, sf))
    counts = _run(spark, match_stream.windowed_counts(matched), "complete")
    return counts.select(F.date_format("window.start", "yyyy-MM-dd HH:mm").alias("hour"), "n")


def w62_stream_duplicates(spark, sf):
    place = _event_files(spark, sf, lambda e: e.union(e.where("event_id % 10 = 0")))
    return _run(spark, match_stream.deduplicated(_stream(spark, place, 100), "event_id"), "append").groupBy("event_type").agg(F.count("*").alias("n"))


def w63_stream_nearest(spark, sf):
    matched = match_stream.match_stream(_stream(spark, _event_files(spark, sf)), "event_type", "IS_A", "event", o.activity(spark, sf))
    return _run(spark, match_stream.nearest_per_key(matched, "user_id"), "complete")


def w64_stream_pairs(spark, sf):
    place, ont = _event_files(spark, sf), o.activity(spark, sf)
    left, right = (match_stream.match_stream(_stream(spark, place, 100), "event_type", "IS_A", t, ont) for t in ("convert", "incident"))
    return _run(spark, match_stream.paired(left, right, "user_id"), "append").groupBy("user_id").agg(F.count("*").alias("n"))


def w65_stream_index(spark, sf):
    """Batches are appended to a term index; after a restart from its files a replayed batch changes nothing."""
    place, path = _event_files(spark, sf), scratch_path(spark, "index")
    index = TermIndex(spark, "event_type", path)
    batches = []

    def write(batch, batch_id):
        batches.append((materialize(batch, "batch"), batch_id))
        match_stream.index_sink(index)(*batches[-1])

    _run(spark, _stream(spark, place), "append", write)
    again = TermIndex.open(spark, path)
    for batch, batch_id in batches[-2:]:
        match_stream.index_sink(again)(batch, batch_id)
    return again.rows().groupBy("term").agg(F.count("*").alias("n"))


def w66_stream_closure(spark, sf):
    """Batches of changed facts are applied to a stored closure, the last one twice, after a restart."""
    ont, path = o.heap(spark, sf), scratch_path(spark, "store")
    store = ClosureStore.build(ont, ["IS_A"], path=path)
    part = table(spark, sf, "part").where("p_partkey > 30 and p_partkey % 29 = 0")
    gone = part.select(F.lit("delete").alias("op"), _node("p_partkey").alias("child"), _node("(p_partkey - 1) div 4").alias("ancestor"))
    new = _heap_inserts(spark, sf).select(F.lit("insert").alias("op"), "child", "ancestor")
    match_stream.closure_sink(store, "IS_A")(gone, 0)
    match_stream.closure_sink(store, "IS_A")(new, 1)
    again = ClosureStore.open(ont, path)
    match_stream.closure_sink(again, "IS_A")(new, 1)
    return again.relation("IS_A").groupBy("root").agg(F.count("*").alias("n"), F.sum("distance").alias("total"))


def _saved(spark, sf, layout="shared"):
    path = scratch_path(spark, "system")
    stored.save_all(path, o.catalogue(spark, sf), o.geo(spark, sf), layout=layout)
    return path


def w56_stored_ontology(spark, sf):
    ont = stored.load(spark, _saved(spark, sf), "catalogue")
    return _keys(sem_match(_parts(spark, sf), "term", "IS_A", "kind:gear", ont))


def w57_system_tables(spark, sf):
    return stored.system_table(spark, _saved(spark, sf), "relationships").groupBy("ontology", "relation").agg(F.count("*").alias("n"))


def w58_layouts(spark, sf):
    """One set of tables for each ontology, or one for all: the same facts by another scan."""
    parts = []
    for layout in stored.LAYOUTS:
        rows = stored.relationships(spark, _saved(spark, sf, layout), "geo", layout)
        parts.append(rows.groupBy("relation").agg(F.count("*").alias("n")).select(F.lit(layout).alias("layout"), "relation", "n"))
    return parts[0].union(parts[1])


def w59_sql_flag_and_path(spark, sf):
    table(spark, sf, "part").select("p_partkey", "p_size", named("part:", F.col("p_partkey")).alias("item")).createOrReplaceTempView("parts_w59")
    text = """select p_partkey, sem_match(item, 'IS_A', 'look:red', 'catalogue') as is_red, coalesce(match_distance(1), -1) as distance, coalesce(match_path(1), '') as path
        from parts_w59 where sem_match(item, 'IS_A', 'kind:gear', 'catalogue', 1) = 1 or p_size > 48 -- sem_match(item"""
    return sem_sql(spark, text, {"catalogue": o.catalogue(spark, sf)})


def w60_disjoint(spark, sf):
    cat = o.catalogue(spark, sf)
    apart = spark.createDataFrame([("kind:gear", "DISJOINT_WITH", "look:red")], "child string, relation string, ancestor string")
    return infer.check_disjoint(cat.with_edges(cat.edges.union(apart)))


def w67_client_walk(spark, sf):
    return baselines.client_walk(o.catalogue(spark, sf), ["IS_A"], "kind:gear")


def w68_mapping_join(spark, sf):
    segments = table(spark, sf, "customer").groupBy("c_mktsegment").agg(F.count("*").alias("n")).withColumn("segment", named("seg:", F.col("c_mktsegment")))
    mapping = o.mapping(spark).edges.select(F.col("child").alias("a"), F.col("ancestor").alias("b"))
    return baselines.mapping_join(segments, "segment", mapping).select("c_mktsegment", "n", F.col("b").alias("kind"))


def w69_alias(spark, sf):
    ont = o.catalogue(spark, sf).define_relation("RELATED", IS_A_OR_EQV)
    return closure_rows(ont, None, "RELATED", "family:0").select("child", "distance")


def w70_table_function(spark, sf):
    register_table_function(o.geo(spark, sf), "PART_OF", "parts_of")
    return spark.sql("select child, distance from parts_of('region:ASIA')")


def w71_rel_clauses(spark, sf):
    register_rel_clauses(spark)
    return spark.sql("select clause, key, relation, negated from rel_clauses('(A OR B) AND NOT A')")


def w72_equality_recall(spark, sf):
    ont, parts = o.catalogue(spark, sf), _parts(spark, sf)
    return measures.recall(baselines.equality(parts, "term", "kind:gear"), sem_match(parts, "term", "IS_A", "kind:gear", ont))


def w51_restriction_classes(spark, sf):
    per_region = table(spark, sf, "nation").groupBy("n_regionkey").agg(F.count("*").cast("int").alias("min_card"))
    none = F.lit(None)
    return loaders.restriction_classes(per_region.select(F.lit("HAS_NATION").alias("property"), "min_card", none.cast("int").alias("max_card"), F.lit("Nation").alias("some_from"), none.cast("string").alias("all_from"))).select("property", "min_card", "some_from")


def w52_measures(spark, sf):
    return measures.expansion(o.catalogue(spark, sf), "IS_A")


def w53_flag(spark, sf):
    flagged = sem_flag(_parts(spark, sf), "term", "IS_A", "look:red", o.catalogue(spark, sf), "is_red")
    return flagged.groupBy("is_red").agg(F.count("*").alias("n"))


def w54_rank_by_distance(spark, sf):
    events = table(spark, sf, "events").select("event_id", "event_type")
    return rank_by_distance(events, "event_type", "IS_A", "event", o.activity(spark, sf), 20, "event_id").select("event_id", "distance")


def w55_class_members(spark, sf):
    return infer.class_members(o.catalogue(spark, sf), "intersection", ["look:red", "kind:gear"])


QUERIES = {f.__name__: f for f in list(globals().values()) if callable(f) and getattr(f, "__name__", "").startswith("w") and getattr(f, "__module__", "") == __name__} | {
    "w11_intersect_terms": _combined("intersect"),
    "w12_union_terms": _combined("union"),
    "w13_minus_terms": _combined("minus"),
    "w15_expand_descend": _geo(None, "PART_OF", "region:ASIA"),
    "w16_expand_ascend": _geo("supplier:1", "PART_OF", None),
    "w18_expand_relation": _geo(None, "PART_OF", None),
    "w19_expand_any_below": _geo(None, None, "region:ASIA"),
    "w20_expand_any_above": _geo("region:ASIA", None, None),
    "w21_expand_any_between": _geo("region:ASIA", None, "region:MIDDLE EAST"),
    "w23a_closure_seminaive": _closure_by("seminaive"),
    "w23b_closure_naive": _closure_by("naive"),
    "w23c_closure_doubling": _closure_by("doubling"),
    "w23d_closure_recursive": _closure_by("recursive"),
    "w39a_exp_match_traverse": _exp_match("traverse"),
    "w39b_exp_match_probe": _exp_match("closure_probe"),
    "w39c_exp_match_index": _exp_match("index"),
    "w39d_exp_match_per_term": _exp_match("per_term"),
}
QUERIES = dict(sorted(QUERIES.items()))
