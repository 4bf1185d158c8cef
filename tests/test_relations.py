import random

import pytest

from conceptframe.model import Ontology, Traits
from conceptframe.operators.baselines import client_walk
from conceptframe.operators.expand import closure_rows
from conceptframe.operators.infer import infer_same_as
from conceptframe.operators.match import MatchFrame, sem_match
from conceptframe.operators.store import ClosureStore, deleted, inserted
from conceptframe.plans import closure
from conceptframe.plans.edges import compose_rules
from conceptframe.plans.relexpr import canon, clauses_of, parse_rel

EDGE = "child string, relation string, ancestor string"


def reach(edges):
    """Least distances (root, term) by plain breadth-first search."""
    below = {}
    for c, a in edges:
        below.setdefault(a, set()).add(c)
    out = {}
    for root in below:
        level, front, seen = 0, {root}, set()
        while front:
            level += 1
            front = {c for f in front for c in below.get(f, ())} - seen
            seen |= front
            out.update({(root, c): level for c in front})
    return out


def test_cnf_distributes_and_keeps_one_key():
    assert [c.key for c in clauses_of("A OR (B AND C)")] == ["A|B", "A|C"]
    assert canon("B or A") == canon("A OR B OR A") == "A|B"
    assert [c.key for c in clauses_of("NOT (A OR B)")] == ["!(A|B)"]
    assert [c.key for c in clauses_of("NOT (A AND B)")] == ["!()"]
    assert canon("NOT NOT A") == "A"
    assert canon("(A AND B) OR A") == "A"


@pytest.mark.parametrize("text", ["A OR", "(A", "AND A", "A B", ""])
def test_parse_errors(text):
    with pytest.raises(ValueError):
        parse_rel(text)


def test_composition_rules_hold_on_all_small_relations():
    domain = [(x, y) for x in range(2) for y in range(2)]
    subsets = [frozenset(p for i, p in enumerate(domain) if m >> i & 1) for m in range(16)]
    swap = lambda r: frozenset((y, x) for x, y in r)
    rules = compose_rules({("f", "g")}, {("g", "h")})
    assert ("f", "h", 1) in rules
    for f in subsets:
        for g in (g for g in subsets if f <= g):
            for h in (h for h in subsets if swap(g) <= h):
                assert swap(f) <= h


def test_closures_agree_with_search_on_random_graphs(spark):
    rng = random.Random(7)
    for _ in range(3):
        n = rng.randint(3, 7)
        edges = {(f"n{rng.randrange(n)}", f"n{rng.randrange(n)}") for _ in range(rng.randint(2, 10))}
        df = spark.createDataFrame(sorted(edges), "child string, ancestor string")
        expected = reach(edges)
        for strategy in ("seminaive", "naive", "doubling"):
            found = {(r.root, r.term): r.distance for r in closure.pairs(df, strategy=strategy).collect()}
            assert found == expected, strategy


def test_acyclic_closure_beyond_the_caps_of_the_statement(spark):
    """100,000 leaves below a chain of eleven: 1,100,055 pairs, more than one statement may give."""
    leaves = spark.range(100_000).selectExpr("concat('leaf', id) child", "'c0' ancestor")
    edges = leaves.union(spark.createDataFrame([(f"c{i}", f"c{i + 1}") for i in range(10)], "child string, ancestor string"))
    found = closure.pairs(edges, acyclic=True)
    assert found.count() == found.select("root", "term").distinct().count() == 1_100_055
    assert found.where("root = 'c10'").groupBy().max("distance").first()[0] == 11
    assert closure.simple_paths(edges).where("size(path) = distance + 1").count() == 1_100_055


def test_simple_paths_by_rounds_equal_the_statement(spark):
    edges = spark.createDataFrame([("b", "a"), ("c", "a"), ("d", "b"), ("d", "c"), ("a", "d"), ("e", "d")], "child string, ancestor string")
    rows = lambda df: sorted((r.root, r.term, r.distance, tuple(r.path)) for r in df.collect())
    assert rows(closure.simple_paths(edges)) == rows(closure.recursive(edges, closure._start(edges, None, True), simple=True))


def test_upkeep_equals_rebuild(spark):
    """Random graphs with cycles: deletions, then insertions, for all roots and for some only."""
    rng = random.Random(3)
    frame = lambda e: spark.createDataFrame(sorted(e) or [("", "")], "child string, ancestor string").where("child <> ''")
    pairs = lambda rows: {(r.root, r.term): r.distance for r in rows.collect()}
    for some in (None, {"n1", "n4"}):
        old = {(f"n{rng.randrange(6)}", f"n{rng.randrange(6)}") for _ in range(8)}
        gone, new = set(rng.sample(sorted(old), 2)), {(f"n{rng.randrange(6)}", f"n{rng.randrange(6)}") for _ in range(2)}
        roots = None if some is None else spark.createDataFrame([(r,) for r in sorted(some)], "root string")
        of = lambda found: {k: d for k, d in found.items() if some is None or k[0] in some}  # noqa: E731, B023
        known = closure.pairs(frame(old), strategy="seminaive")
        known = known if roots is None else known.join(roots, "root", "left_semi")
        left = deleted(known, frame(old - gone), frame(gone), roots)
        assert pairs(left) == of(reach(old - gone))
        assert pairs(inserted(left, frame((old - gone) | new), frame(new), roots)) == of(reach((old - gone) | new))


def test_store_upkeep_follows_what_facts_mean(spark):
    """One-hop clauses, mirror images, subproperties and facts that something else still implies."""
    facts = [("a", "R", "b"), ("b", "R", "c"), ("a", "NEAR", "b"), ("b", "NEAR", "a"), ("x", "SUB", "y"), ("x", "R", "y"), ("p", "T", "q")]
    ont = Ontology("t", spark.createDataFrame(facts, EDGE), {"R": Traits(), "NEAR": Traits(symmetric=True), "SUB": Traits(), "T": Traits(transitive=True)}, frozenset({("SUB", "R")}))
    store = ClosureStore.build(ont, ["R", "NEAR", "T OR NEAR"], with_paths=True)
    frame = lambda rows: spark.createDataFrame(rows, EDGE)
    stored = lambda rel: {(r.root, r.term, r.distance) for r in store.relation(rel).collect()}
    store.apply(inserts=frame([("c", "R", "d"), ("q", "T", "a")]), deletes=frame([("a", "NEAR", "b"), ("x", "SUB", "y")]), rebuild_share=9.0)
    assert stored("R") == {("b", "a", 1), ("c", "b", 1), ("d", "c", 1), ("y", "x", 1)}
    assert stored("NEAR") == {("a", "b", 1), ("b", "a", 1)}  # the fact the other way round is left
    assert ("b", "p", 3) in stored("T OR NEAR")
    store.apply("NEAR", deletes=spark.createDataFrame([("b", "a")], "child string, ancestor string"), rebuild_share=9.0)
    assert stored("NEAR") == set() and ("b", "p", 3) not in stored("T OR NEAR")
    store.apply("T", updates=spark.createDataFrame([("q", "a", "z")], "child string, ancestor string, new_ancestor string"), rebuild_share=9.0)
    rows = {(r.root, r.term, r.distance, tuple(r.path)) for r in store.read("NEAR|T", True).collect()}
    assert rows == {("q", "p", 1, ("q", "p")), ("z", "q", 1, ("z", "q")), ("z", "p", 2, ("z", "q", "p"))}


def test_partial_store_takes_up_what_lies_below_a_new_edge(spark):
    ont = Ontology("t", spark.createDataFrame([("x2", "IS_A", "x1"), ("x1", "IS_A", "top"), ("y1", "IS_A", "y2")], EDGE), {"IS_A": Traits(transitive=True)})
    store = ClosureStore.build(ont, ["IS_A"], roots=spark.createDataFrame([("top",)], "root string"), with_paths=True)
    store.apply("IS_A", inserts=spark.createDataFrame([("y2", "top")], "child string, ancestor string"), rebuild_share=9.0)
    assert {(r.term, r.distance, len(r.path)) for r in store.read("IS_A", True).collect()} == {("x1", 1, 2), ("x2", 2, 3), ("y2", 1, 2), ("y1", 2, 3)}
    store.apply("IS_A", deletes=spark.createDataFrame([("x1", "top")], "child string, ancestor string"), rebuild_share=9.0)
    assert {r.term for r in store.lookup("IS_A", "top").collect()} == {"y2", "y1"}


def test_best_path_of_a_graph_with_very_many_paths(spark):
    """Thirty layers of diamonds: a thousand million paths, sixty-one levels, one best path a pair."""
    rows = [(f"{i + 1:02d}", "IS_A", f"{i:02d}{s}") for i in range(30) for s in "ab"] + [(f"{i:02d}{s}", "IS_A", f"{i:02d}") for i in range(30) for s in "ab"]
    ont = Ontology("t", spark.createDataFrame(rows, EDGE), {"IS_A": Traits(transitive=True)}, acyclic=True)
    (last,) = closure_rows(ont, "30", "IS_A", "00", paths="best").collect()
    assert last.distance == 60 and last.path == "/".join(x for i in range(30) for x in (f"{i:02d}", f"{i:02d}a")) + "/30"
    up = closure_rows(ont, "30", "IS_A", None, paths="best").where("ancestor = '00'").first()
    assert up.path == last.path
    with pytest.raises(ValueError, match="more than 1000 paths"):
        closure_rows(ont, None, "IS_A", "00", paths="all", max_paths=1000)
    with pytest.raises(ValueError, match="more than 5 edges"):
        closure_rows(ont, "30", "IS_A", None, paths="all", max_depth=5)


@pytest.fixture(scope="module")
def food(spark):
    edges = [("salsa", "IS_A", "latin"), ("tapas", "IS_A", "latin"), ("latin", "IS_A", "western"), ("american", "IS_A", "western"), ("brazilian", "IS_A", "south"), ("south", "EQV", "latin"),
             ("indian", "IS_A", "asian"), ("chinese", "IS_A", "asian"), ("indian", "HOTTEST", "asian")]
    ont = Ontology("food", spark.createDataFrame(edges, EDGE), {"IS_A": Traits(transitive=True), "EQV": Traits(symmetric=True, transitive=True), "HOTTEST": Traits(transitive=True)})
    served = [(1, "american"), (2, "salsa"), (2, "american"), (11, "brazilian"), (12, "salsa"), (12, "indian"), (13, "chinese"), (14, "tapas"), (15, None), (16, "unknown")]
    return ont, spark.createDataFrame(served, "r int, cuisine string")


def ids(df):
    return sorted({x.r for x in df.collect()})


def test_worked_example(food):
    ont, served = food
    assert ids(sem_match(served, "cuisine", "IS_A", "latin", ont)) == [2, 12, 14]
    assert ids(sem_match(served, "cuisine", "IS_A OR EQV", "latin", ont)) == [2, 11, 12, 14]
    assert ids(sem_match(served, "cuisine", "IS_A AND HOTTEST", "asian", ont)) == [12]
    assert ids(sem_match(served, "cuisine", "NOT EQV", "latin", ont)) == [2, 12, 14]
    assert ids(sem_match(served, "cuisine", "IS_A", "latin", ont, expect=0)) == [1, 2, 11, 12, 13, 16]
    for mode in ("traverse", "per_term", "in_subquery"):
        assert ids(sem_match(served, "cuisine", "IS_A", "latin", ont, mode=mode)) == [2, 12, 14]


def test_measures_and_labels(food):
    ont, served = food
    m = MatchFrame(served).match("cuisine", "IS_A", "western", ont, 5, measures="all")
    rows = m.df.select("cuisine", m.match_distance(5).alias("d"), m.match_path(5).alias("p"), m.match_distance_all(5).alias("all")).collect()
    assert {(r.cuisine, r.d, r.p) for r in rows} == {("american", 1, "western/american"), ("salsa", 2, "western/latin/salsa"), ("tapas", 2, "western/latin/tapas")}
    with pytest.raises(KeyError):
        m.match_distance(6)
    with pytest.raises(KeyError):
        sem_match(served, "cuisine", "NO_SUCH", "latin", ont)


def test_store_agrees_and_partial_store_misses(spark, food):
    ont, served = food
    store = ClosureStore.build(ont, ["IS_A"], roots=spark.createDataFrame([("latin",)], "root string"))
    assert {r.term for r in store.lookup("IS_A", "latin").collect()} == {"salsa", "tapas"}
    assert store.lookup("IS_A", "western") is None
    assert ids(sem_match(served, "cuisine", "IS_A", "western", ont, store=store)) == [1, 2, 12, 14]


def test_mechanisms_agree_and_have_their_own_plans(spark, food, tmp_path):
    from conceptframe.functions.sqlfront import explain_match
    from conceptframe.operators.store import TermIndex

    ont, served = food
    place = str(tmp_path / "served")
    served.repartition(3, "r").write.parquet(place)
    table = spark.read.parquet(place)
    store, index = ClosureStore.build(ont, ["IS_A", "EQV"], with_paths=True), TermIndex.create(place, "cuisine", spark)
    plans = {}
    for mode in ("traverse", "closure_probe", "index", "auto"):
        found = sem_match(table, "cuisine", "IS_A", "latin", ont, mode=mode, store=store, index=index)
        assert ids(found) == [2, 12, 14], mode
        plans[mode] = found._jdf.queryExecution().optimizedPlan().toString()
    assert "LeftSemi" in plans["traverse"] and "__root" in plans["closure_probe"] and "modified" in plans["index"]
    index.cluster()
    assert ids(index.match_clustered(store.lookup("IS_A", "latin"))) == [2, 12, 14]
    m = MatchFrame(table).match("cuisine", "IS_A", "western", ont, 1, store=store, index=index)
    assert {(r.r, r.d, r.p) for r in m.df.select("r", m.match_distance(1).alias("d"), m.match_path(1).alias("p")).collect() if r.r == 12} == {(12, 2, "western/latin/salsa")}
    assert {r.path for r in closure_rows(ont, None, "IS_A", "latin", paths="best", store=store).collect()} == {"latin/salsa", "latin/tapas"}
    assert "mechanism: index" in explain_match(ont, "IS_A", "latin", store, index) and "mechanism: traverse" in explain_match(ont, "IS_A OR EQV", "latin", store, index)
    for bad in ({"mode": "index", "store": store}, {"mode": "closure_probe"}):
        with pytest.raises(ValueError):
            sem_match(table, "cuisine", "IS_A", "latin", ont, **bad)
    more = str(tmp_path / "more")
    spark.createDataFrame([(12, "tapas"), (17, "salsa")], "r int, cuisine string").write.parquet(more)
    index.replace(place, "r in (2, 12)", more)
    assert sorted(r.term for r in index.rows().collect()) == ["american", "brazilian", "chinese", "salsa", "tapas", "tapas", "unknown"]
    again = TermIndex.open(spark, index.path) if index.save() is None else None
    assert again.rows().count() == 7


def test_an_index_refuses_files_that_changed(spark, tmp_path):
    import os

    from conceptframe.operators.store import TermIndex

    place = str(tmp_path / "t")
    spark.createDataFrame([("a",), ("b",)], "x string").coalesce(1).write.parquet(place)
    index = TermIndex.create(place, "x", spark)
    terms = spark.createDataFrame([("a", 1)], "term string, distance int")
    assert index.match(spark.read.parquet(place), terms).count() == 1
    for f in os.listdir(place):
        if f.endswith(".parquet"):
            os.utime(f"{place}/{f}", (1, 1))
    with pytest.raises(Exception, match="older than"):
        index.match(spark.read.parquet(place), terms).collect()


def test_store_answers_for_equal_individuals(spark):
    ont = infer_same_as(Ontology("t", spark.createDataFrame([("a", "KEY", "k"), ("b", "KEY", "k"), ("c", "IS_A", "b"), ("b", "IS_A", "top")], EDGE), {"KEY": Traits(inverse_functional=True), "IS_A": Traits(transitive=True)}))
    store = ClosureStore.build(ont, ["IS_A"])
    rows = spark.createDataFrame([(1, "a"), (2, "b"), (3, "c"), (4, "top")], "r int, t string")
    for kept in (None, store):
        assert ids(sem_match(rows, "t", "IS_A", "top", ont, store=kept)) == [1, 2, 3]
        assert ids(sem_match(rows, "t", "IS_A", "b", ont, store=kept)) == [3]
    assert ids(sem_match(rows, "t", "IS_A", "top", ont, store=store, mode="closure_probe")) == [1, 2, 3]


def test_profile_check(spark):
    from conceptframe.operators.infer import validate_profile

    edges = spark.createDataFrame([("a", "R", "b")], EDGE)
    validate_profile(Ontology("t", edges, {"R": Traits(transitive=True)}))
    with pytest.raises(ValueError, match="transitive and functional"):
        validate_profile(Ontology("t", edges, {"R": Traits(transitive=True, functional=True)}))
    with pytest.raises(ValueError, match="undeclared"):
        validate_profile(Ontology("t", edges, {"S": Traits()}))


def test_stored_ontologies_come_back_whole(spark, tmp_path):
    from conceptframe.sources import stored

    edges = spark.createDataFrame([("a", "R", "b"), ("b", "R", "c")], EDGE)
    same = spark.createDataFrame([("a", "a"), ("z", "a")], "member string, canonical string")
    ont = Ontology("t", edges, {"R": Traits(transitive=True, domain="d"), "S": Traits(symmetric=True)}, frozenset({("S", "R")}), frozenset({("R", "S")}), same, aliases={"Q": "R OR S"}, acyclic=True)
    for layout in stored.LAYOUTS:
        path = str(tmp_path / layout)
        stored.save_all(path, ont, layout=layout)
        again = stored.load(spark, path, "t", layout)
        assert (again.properties, again.sub_of, again.inverse_sub, again.aliases, again.acyclic) == (ont.properties, ont.sub_of, ont.inverse_sub, ont.aliases, True)
        assert sorted(again.edges.collect()) == sorted(edges.collect()) and again.same_as.count() == 2
        assert stored.load(spark, path, stored.BOOT, layout).properties == stored.bootstrap(spark).properties
    assert {r.name for r in stored.visible(spark, str(tmp_path / "shared")).collect()} == {"t", "bootstrap"}


def test_same_as_by_functional_and_inverse_functional(spark):
    edges = [("a", "KEY", "k1"), ("b", "KEY", "k1"), ("a", "MOTHER", "m"), ("b", "MOTHER", "n"), ("c", "KEY", "k2")]
    ont = infer_same_as(Ontology("t", spark.createDataFrame(edges, EDGE), {"KEY": Traits(inverse_functional=True), "MOTHER": Traits(functional=True)}))
    assert {(r.member, r.canonical) for r in ont.same_as.collect()} == {("a", "a"), ("b", "a"), ("m", "m"), ("n", "m")}


def test_symmetric_and_reflexive(spark):
    ont = Ontology("t", spark.createDataFrame([("x", "NEAR", "y"), ("y", "NEAR", "z"), ("c", "SUBCLASS_OF", "d")], EDGE), {"NEAR": Traits(symmetric=True)})
    assert {(r.child, r.ancestor) for r in closure_rows(ont, None, "NEAR").collect()} == {("x", "y"), ("y", "x"), ("y", "z"), ("z", "y")}
    assert {(r.child, r.ancestor, r.distance) for r in closure_rows(ont, None, "SUBCLASS_OF").collect()} == {("c", "d", 1), ("c", "c", 0), ("d", "d", 0)}


OWL_DOCUMENT = """<rdf:RDF xmlns:rdf="http://www.w3.org/1999/02/22-rdf-syntax-ns#" xmlns:rdfs="http://www.w3.org/2000/01/rdf-schema#" xmlns:owl="http://www.w3.org/2002/07/owl#" xmlns:u="u:" xml:base="b:o">
<owl:Class rdf:about="u:Cat"><rdfs:label>cat</rdfs:label><rdfs:subClassOf rdf:resource="u:Animal"/><rdfs:subClassOf><owl:Restriction><owl:onProperty rdf:resource="u:has"/><owl:minCardinality>2</owl:minCardinality></owl:Restriction></rdfs:subClassOf></owl:Class>
<owl:TransitiveProperty rdf:about="u:in"><owl:inverseOf rdf:resource="u:has"/></owl:TransitiveProperty><owl:ObjectProperty rdf:about="u:has"/>
<owl:ObjectProperty rdf:about="u:near"><rdf:type rdf:resource="http://www.w3.org/2002/07/owl#SymmetricProperty"/><rdfs:subPropertyOf rdf:resource="u:in"/></owl:ObjectProperty>
<u:Cat rdf:ID="tom"><u:in rdf:resource="u:house"/></u:Cat></rdf:RDF>"""


def test_owl_documents_are_read(spark, tmp_path):
    from conceptframe.sources import loaders

    (tmp_path / "a.owl").write_text(OWL_DOCUMENT)
    ont, restrictions = loaders.load_owl_xml(spark, str(tmp_path / "a.owl"), "t")
    found = {tuple(r) for r in ont.edges.collect()}
    blank = restrictions.first()
    assert (blank["property"], blank.min_card, blank.max_card) == ("u:has", 2, None)
    assert found == {("u:Cat", "SUBCLASS_OF", "u:Animal"), ("u:Cat", "SUBCLASS_OF", blank.node), ("b:o#tom", "TYPE", "u:Cat"), ("b:o#tom", "u:in", "u:house"), ("u:near", "SUBPROPERTY_OF", "u:in")}
    assert ont.properties["u:in"].transitive and ont.properties["u:near"].symmetric and ("u:near", "u:in") in ont.sub_of and ("u:has", "u:in") in ont.inverse_sub
    (tmp_path / "b.owl").write_text(OWL_DOCUMENT.replace("minCardinality", "hasValue"))
    with pytest.raises(ValueError, match="hasValue"):
        loaders.load_owl_xml(spark, str(tmp_path / "b.owl"), "t")


def test_ntriples_keep_blank_nodes_and_refuse_the_rest(spark, tmp_path):
    from conceptframe.sources import loaders

    (tmp_path / "a.nt").write_text('<a> <r> _:x .\n_:x <r> <b> . # end\n# note\n_:x <s> "1"^^<int> .\n')
    assert {tuple(r) for r in loaders.load_ntriples(spark, str(tmp_path / "a.nt"), "t", {}).edges.collect()} == {("a", "r", "_:x"), ("_:x", "r", "b"), ("_:x", "s", "1")}
    (tmp_path / "b.nt").write_text("<a> <r> b .\n")
    with pytest.raises(Exception, match="not a triple"):
        loaders.load_ntriples(spark, str(tmp_path / "b.nt"), "t", {}).edges.collect()
    with pytest.raises(Exception, match="load_owl"):
        loaders.load_rdf_xml(spark.createDataFrame([('<Class rdf:about="a"><subClassOf rdf:resource="b"/></Class>',)], "value string"), "t", {}).edges.collect()


def test_many_like_rows_in_a_small_file_are_not_broadcast(spark):
    """Their file is far below Spark's own threshold, the rows in memory aren't."""
    from pyspark.sql import functions as F

    from conceptframe.functions.runtime import broadcast_if_small, materialize

    places = materialize(spark.range(60_000).select((F.col("id") % 3).alias("k"), F.lit("file:/a/long/path/of/one/file").alias("file")), "places")
    plan = lambda df: spark.range(9).join(df, F.col("id") == F.col("k"))._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" not in plan(broadcast_if_small(places)) and "BroadcastHashJoin" in plan(broadcast_if_small(places, 60_000))


def test_client_walk_is_whole_whether_or_not_the_edges_fit(spark):
    rows = [("b", "IS_A", "a"), ("c", "IS_A", "b"), ("d", "IS_A", "b"), ("d", "IS_A", "c"), ("b", "IS_A", "d"), ("x", "IS_A", "y"), ("e", "OTHER", "a")]
    ont = Ontology("t", spark.createDataFrame(rows, EDGE), {"IS_A": Traits(transitive=True)})
    for most in (1_000_000, 3):
        walk = lambda top: sorted(r.term for r in client_walk(ont, ["IS_A"], top, most).collect())  # noqa: E731, B023
        assert walk("a") == ["b", "c", "d"] and walk("b") == ["b", "c", "d"] and walk("y") == ["x"] and walk("e") == walk("nowhere") == []
    assert client_walk(ont, ["NONE"], "a").count() == 0


def test_recursive_statement_is_whole_beyond_the_session_cap_of_rows(spark):
    """Known to be acyclic, it ends by itself; otherwise the cap stays, as it may not."""
    edges = spark.createDataFrame([(f"n{i}", f"n{(i - 1) // 2}") for i in range(1, 40)], "child string, ancestor string")
    spark.conf.set("spark.sql.cteRecursionRowLimit", "50")
    try:
        found = closure.pairs(edges, acyclic=True, strategy="recursive").collect()
        with pytest.raises(Exception, match="RECURSION_ROW_LIMIT"):
            closure.pairs(edges, strategy="recursive").collect()
    finally:
        spark.conf.unset("spark.sql.cteRecursionRowLimit")
    assert len(found) > 50 and sorted(found) == sorted(closure.pairs(edges, strategy="seminaive").collect())
