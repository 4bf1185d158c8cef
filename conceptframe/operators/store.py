"""Precomputed closures and the index from terms to rows, as sorted parquet, with upkeep."""

from __future__ import annotations

import json
import time
import uuid
from dataclasses import dataclass, field, replace
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from conceptframe.functions.runtime import broadcast_if_small, materialize, scratch_path
from conceptframe.model import Ontology
from conceptframe.operators.expand import closure_rows
from conceptframe.plans import closure
from conceptframe.plans.edges import edges_for, unbounded
from conceptframe.plans.relexpr import Clause, clauses_of


def _write_note(spark: SparkSession, path: str, note: dict) -> None:
    spark.createDataFrame([(json.dumps(note),)], "value string").coalesce(1).write.text(f"{path}/note-{time.time_ns():020d}")


def _read_note(spark: SparkSession, path: str) -> dict:
    """The latest note; one that was cut off has no mark of success."""
    target = spark._jvm.org.apache.hadoop.fs.Path(f"{path}/note-*/_SUCCESS")
    found = target.getFileSystem(spark._jsc.hadoopConfiguration()).globStatus(target)
    latest = max(str(f.getPath().getParent()) for f in found)
    return json.loads(spark.read.text(latest).first()[0])


@dataclass
class ClosureStore:
    """closure(relation, root, term, distance), one part a canonical relation key, sorted by (root,
    term): a lookup by relation and root reads one directory and few row groups. The best paths stand in
    a table of their own, built if asked for, so that the hot table stays narrow."""

    ont: Ontology
    path: str
    keys: dict[str, str] = field(default_factory=dict)  # canonical key -> current version's path
    paths: dict[str, str] = field(default_factory=dict)  # the same for the table of best paths
    partial: dict[str, DataFrame] = field(default_factory=dict)
    clauses: dict[str, Clause] = field(default_factory=dict)

    @classmethod
    def build(cls, ont: Ontology, relations: list[str], strategy: str = "auto", roots: DataFrame | None = None, max_rows: int | None = None, with_paths: bool = False, path: str | None = None) -> ClosureStore:
        """Kept under path, or for as long as the application runs. roots(root) keeps those groups only, and only they are traversed; a lookup of any other root
        misses. Refuses to keep more than max_rows of a relation."""
        store = cls(ont, path or scratch_path(ont.spark, f"store-{ont.name}"))
        for rel in relations:
            for c in clauses_of(rel, ont.aliases):
                store.clauses[c.key] = c
                if roots is not None:
                    store.partial[c.key] = roots
                store._rebuild(c, strategy, with_paths)
                if max_rows is not None and store.read(c.key).count() > max_rows:
                    del store.keys[c.key]
                    raise ValueError(f"closure of {c.key} has more than {max_rows} rows; keep some roots only")
        return store

    def save(self) -> None:
        """Write down what open() needs: where the current versions are, and the current facts."""
        facts = f"{self.path}/facts-{uuid.uuid4().hex}"
        self.ont.edges.write.parquet(facts)
        roots = {}
        for key, df in self.partial.items():
            roots[key] = f"{self.path}/roots-{uuid.uuid4().hex}"
            df.write.parquet(roots[key])
        clauses = {k: [sorted(c.positive), None if c.negative is None else sorted(c.negative)] for k, c in self.clauses.items()}
        _write_note(self.ont.spark, self.path, {"keys": self.keys, "paths": self.paths, "roots": roots, "clauses": clauses, "facts": facts, "acyclic": self.ont.acyclic})

    @classmethod
    def open(cls, ont: Ontology, path: str) -> ClosureStore:
        """A saved store; of ont its properties and rules are taken, the facts are the saved ones."""
        note, spark = _read_note(ont.spark, path), ont.spark
        clauses = {k: Clause(frozenset(p), None if n is None else frozenset(n)) for k, (p, n) in note["clauses"].items()}
        partial = {k: spark.read.parquet(p) for k, p in note["roots"].items()}
        return cls(replace(ont, edges=spark.read.parquet(note["facts"]), acyclic=note["acyclic"]), path, note["keys"], note["paths"], partial, clauses)

    def _rebuild(self, clause, strategy: str = "auto", with_paths: bool = False) -> None:
        edges, deep, roots = edges_for(clause, self.ont), unbounded(clause, self.ont), self.partial.get(clause.key)
        if with_paths:
            best = materialize(self._best(clause, edges, roots), "best")
            self._write(clause.key, best, best)
        elif roots is None:
            straight = clause.single is not None and self.ont.acyclic and not self.ont.traits(clause.single).symmetric and not self.ont.inverse_sub
            self._write(clause.key, closure.pairs(edges, None, deep, straight, strategy))
        else:
            start = closure._start(edges, None, False).join(roots, "root", "left_semi")
            self._write(clause.key, closure.seminaive(edges, start) if deep else closure.shortest(start))

    def _best(self, clause, edges: DataFrame, roots: DataFrame | None) -> DataFrame:
        start = closure._start(edges, None, True)
        start = start if roots is None else start.join(roots, "root", "left_semi")
        return closure.best_rounds(edges, start, unbounded(clause, self.ont))

    def _write(self, key: str, rows: DataFrame, best: DataFrame | None = None) -> None:
        version = f"{self.path}/{uuid.uuid4().hex}"
        rows.select("root", "term", "distance").repartitionByRange("root").sortWithinPartitions("root", "term").write.parquet(version)
        if best is not None:
            best.select("root", "term", "path").repartitionByRange("root").sortWithinPartitions("root", "term").write.parquet(f"{version}-paths")
            self.paths[key] = f"{version}-paths"
        self.keys[key] = version  # readers see the new version from here on

    def read(self, key: str, with_path: bool = False) -> DataFrame:
        rows = self.ont.spark.read.parquet(self.keys[key])
        return rows.join(self.ont.spark.read.parquet(self.paths[key]), ["root", "term"]) if with_path else rows

    def holds(self, key: str, root: str | None, with_path: bool = False) -> bool:
        """Whether a lookup by this key and root, or by all roots, has its whole answer here."""
        if key not in self.keys or (with_path and key not in self.paths):
            return False
        if key in self.partial:
            return root is not None and not self.partial[key].where(F.col("root") == root).isEmpty()
        return True

    def relation(self, rel: str) -> DataFrame:
        """All stored pairs of an expression; clauses are intersected, the largest distance counts."""
        clauses = clauses_of(rel, self.ont.aliases)
        rows = self.read(clauses[0].key)
        for c in clauses[1:]:
            other = self.read(c.key).withColumnRenamed("distance", "d2")
            rows = rows.join(other, ["root", "term"]).select("root", "term", F.greatest("distance", "d2").alias("distance"))
        return rows

    def lookup(self, rel: str, root: str) -> DataFrame | None:
        """root, term, distance; None if a clause of the expression, or this root, isn't stored."""
        if not all(self.holds(c.key, root) for c in clauses_of(rel, self.ont.aliases)):
            return None
        return self.relation(rel).where(F.col("root") == root)

    def stats(self) -> DataFrame:
        """relation, n_rows, depth, bytes of the pairs, bytes of the paths."""
        parts = []
        for k in self.keys:
            size, more = self._bytes(self.keys[k]), self._bytes(self.paths[k]) if k in self.paths else 0
            parts.append(self.read(k).agg(F.count("*").alias("n_rows"), F.max("distance").alias("depth")).select(F.lit(k).alias("relation"), "*", F.lit(size).cast("long").alias("n_bytes"), F.lit(more).cast("long").alias("path_bytes")))
        return reduce(DataFrame.union, parts)

    def _bytes(self, path: str) -> int:
        spark = self.ont.spark
        target = spark._jvm.org.apache.hadoop.fs.Path(path)
        return target.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(target).getLength()

    @staticmethod
    def advise(queries: DataFrame, sizes: DataFrame, budget_rows: int, levels: int = 1 << 12) -> DataFrame:
        """queries(root), sizes(root, n_rows) -> roots worth storing: most queries served per stored
        row first, while the running sum of rows stays within the budget.

        The running sum is taken twice: over the sums of score levels, which are at most `levels` rows, and
        within each level by itself, so no task holds all roots."""
        hits = queries.groupBy("root").agg(F.count("*").alias("n_queries"))
        scored = hits.join(sizes.where("n_rows > 0"), "root").withColumn("score", F.col("n_queries") / F.col("n_rows"))
        scored = materialize(scored.withColumn("level", F.round(F.log2("score") * (levels // 64)).cast("long")), "scores")
        steps = scored.groupBy("level").agg(F.sum("n_rows").alias("rows"))
        before = steps.withColumn("before", F.sum("rows").over(Window.orderBy(F.desc("level")).rowsBetween(Window.unboundedPreceding, 0)) - F.col("rows")).select("level", "before")
        within = Window.partitionBy("level").orderBy(F.desc("score"), "root").rowsBetween(Window.unboundedPreceding, 0)
        ranked = scored.withColumn("inside", F.sum("n_rows").over(within)).join(F.broadcast(before), "level")
        return ranked.where(F.col("before") + F.col("inside") <= budget_rows).select("root", "n_queries", "n_rows")

    def apply(self, rel: str | None = None, inserts: DataFrame | None = None, deletes: DataFrame | None = None, updates: DataFrame | None = None, rebuild_share: float = 0.1) -> None:
        """Upkeep of all stored clauses for changed facts(child, relation, ancestor), where relation may be
        absent if rel names one; updates(child, relation, ancestor, new_ancestor) are a deletion and an
        insertion each. Deletions go first. What a fact means for a clause (mirror image, subproperties,
        inverses, equal individuals) is derived as for a traversal, so a pair goes only if no other fact
        implies its edge. A change of more than rebuild_share of a clause's edges is a rebuild."""

        def facts(df: DataFrame | None) -> DataFrame | None:
            if df is None:
                return None
            named = df if "relation" in df.columns else df.withColumn("relation", F.lit(rel))
            return named.select("child", "relation", "ancestor").na.drop().distinct()

        gone, new = facts(deletes), facts(inserts)
        if updates is not None:
            named = updates if "relation" in updates.columns else updates.withColumn("relation", F.lit(rel))
            moved = facts(named.select("child", "relation", F.col("new_ancestor").alias("ancestor")))
            gone = facts(named) if gone is None else gone.union(facts(named)).distinct()
            new = moved if new is None else new.union(moved).distinct()
        before = self.ont
        edges = before.edges if gone is None else before.edges.join(gone, ["child", "relation", "ancestor"], "left_anti")
        edges = edges if new is None else edges.unionByName(new).distinct()
        self.ont = replace(before, edges=materialize(edges, "edges"), acyclic=before.acyclic and new is None)
        for key in list(self.keys):
            self._keep_up(self.clauses[key], before, gone, new, rebuild_share)

    def _keep_up(self, clause, before: Ontology, gone: DataFrame | None, new: DataFrame | None, rebuild_share: float) -> None:
        ends = ["child", "ancestor"]
        old, now = edges_for(clause, before), materialize(edges_for(clause, self.ont), "edges")
        lost = None if gone is None else materialize(edges_for(clause, replace(before, edges=gone)).join(now, ends, "left_anti").join(old, ends, "left_semi"), "lost")
        added = None if new is None else materialize(edges_for(clause, replace(before, edges=new)).join(old, ends, "left_anti"), "added")
        changed = [d for d in (lost, added) if d is not None]
        n_changed = sum(d.count() for d in changed)
        if not n_changed:
            return
        with_paths, roots = clause.key in self.paths, self.partial.get(clause.key)
        if n_changed > rebuild_share * max(1, old.count()):
            self._rebuild(clause, with_paths=with_paths)
            return
        known = self.read(clause.key)
        first = known
        if not unbounded(clause, self.ont):
            rows = known if lost is None else known.join(_as_pairs(lost), ["root", "term"], "left_anti")
            if added is not None:
                more = _as_pairs(added) if roots is None else _as_pairs(added).join(roots, "root", "left_semi")
                rows = rows.select("root", "term", "distance").union(more).distinct()
        else:
            rows = known
            if lost is not None:
                left = now if added is None else now.join(added, ends, "left_anti")
                rows = deleted(rows, left, lost, roots)
            if added is not None:
                rows = inserted(rows, now, added, roots)
        rows = materialize(rows, "kept-up")
        if not with_paths:
            self._write(clause.key, rows)
            return
        # a root's best paths may change where it reaches the ancestor end of a changed edge, before or after
        tops = reduce(DataFrame.union, [d.select(F.col("ancestor").alias("t")) for d in changed]).distinct()
        reach = [k.join(tops, F.col("term") == F.col("t"), "left_semi").select("root") for k in (first, rows)]
        touched = materialize(reduce(DataFrame.union, reach).union(tops.select("t")).distinct(), "touched")
        touched = touched if roots is None else touched.join(roots, "root", "left_semi")
        anew = self._best(clause, now, touched).select("root", "term", "path")
        kept = self.ont.spark.read.parquet(self.paths[clause.key]).join(touched, "root", "left_anti")
        self._write(clause.key, rows, materialize(kept.select("root", "term", "path").union(anew), "paths"))


def _as_pairs(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("ancestor").alias("root"), F.col("child").alias("term"), F.lit(1).alias("distance"))


def _relax(known: DataFrame, seeds: DataFrame, edges: DataFrame, only: DataFrame | None = None) -> DataFrame:
    """known pairs with seeds merged in by least distance, and what improves followed along the edges until
    nothing improves. `only` bounds the pairs that may change. Each round costs what improved in it."""
    known, down = known.select("root", "term", "distance"), edges.select(F.col("ancestor").alias("from"), F.col("child").alias("to"))
    better = seeds
    while True:
        better = closure.shortest(better if only is None else better.join(only, ["root", "term"], "left_semi"))
        was = known.withColumnRenamed("distance", "was")
        better = materialize(better.join(was, ["root", "term"], "left").where("was is null or distance < was").select("root", "term", "distance"), "better")
        if better.isEmpty():
            return known
        known = materialize(known.join(better.select("root", "term"), ["root", "term"], "left_anti").union(better), "relax")
        better = better.join(down, F.col("term") == F.col("from")).select("root", F.col("to").alias("term"), (F.col("distance") + 1).alias("distance"))


def _above(known: DataFrame, edges: DataFrame, roots: DataFrame | None) -> DataFrame:
    """(root, a, up): every root at or above the ancestor end of one of the edges, how far, and the child end."""
    ends = edges.select(F.col("ancestor").alias("b"), F.col("child").alias("a"))
    own = ends.select(F.col("b").alias("root"), "a", F.lit(0).alias("up"))
    own = own if roots is None else own.join(roots, "root", "left_semi")
    return own.union(known.join(broadcast_if_small(ends), F.col("term") == F.col("b")).select("root", "a", F.col("distance").alias("up")))


def inserted(known: DataFrame, edges: DataFrame, added: DataFrame, roots: DataFrame | None = None) -> DataFrame:
    """known pairs (of the stored roots) after `added` joined the edges(child, ancestor), which include
    them: whoever reaches the upper end reaches the lower one, and from there on along all edges."""
    seeds = _above(known, added, roots).select("root", F.col("a").alias("term"), (F.col("up") + 1).alias("distance"))
    return _relax(known, seeds, edges)


def deleted(known: DataFrame, edges: DataFrame, lost: DataFrame, roots: DataFrame | None = None) -> DataFrame:
    """known pairs after `lost` left; edges are those that remain. Pairs that a shortest route over a lost
    edge may have given are taken out and derived anew from the rest.

    With pairs of all roots such a route is looked up in both halves; with some roots only, the lower half
    isn't stored, and all pairs of a root from the edge's depth on are suspects."""
    tight = _above(known, lost, roots)
    if roots is None:
        below = known.select(F.col("root").alias("a"), F.col("term").alias("t"), F.col("distance").alias("down"))
        routes = tight.join(below, "a").select("root", F.col("t").alias("term"), (F.col("up") + 1 + F.col("down")).alias("d")).union(tight.select("root", F.col("a").alias("term"), (F.col("up") + 1).alias("d")))
        suspects = known.join(routes, ["root", "term"]).where("distance = d").select("root", "term").distinct()
    else:
        depth = tight.groupBy("root").agg((F.min("up") + 1).alias("from_depth"))
        suspects = known.join(depth, "root").where("distance >= from_depth").select("root", "term")
    suspects = materialize(suspects, "suspects")
    kept = materialize(known.join(suspects, ["root", "term"], "left_anti"), "kept")
    direct = _as_pairs(edges)
    longer = kept.join(edges, kept["term"] == edges["ancestor"]).select("root", F.col("child").alias("term"), (F.col("distance") + 1).alias("distance"))
    return _relax(kept, direct.union(longer), edges, suspects)


@dataclass
class TermIndex:
    """(term, file, row): where in a parquet table a term stands. Rows are named by file and position,
    as tables may have no key; a file that changed since is refused. Later inserts are further parts."""

    spark: SparkSession
    column: str
    path: str
    prefix: str = ""
    parts: list[str] = field(default_factory=list)
    dead: list[DataFrame] = field(default_factory=list)
    tables: list[str] = field(default_factory=list)
    copy: str | None = None

    #: More files than this are not listed one by one: the whole table is read.
    MAX_FILES = 1000

    @classmethod
    def create(cls, table_path: str, column: str, spark: SparkSession, prefix: str = "", path: str | None = None) -> TermIndex:
        """Kept under path, or for as long as the application runs."""
        index = cls(spark, column, path or scratch_path(spark, f"index-{column}"), prefix)
        index.append(table_path)
        return index

    def save(self) -> None:
        """Write down what open() needs. Tombstones are merged away first."""
        if self.dead:
            self.compact()
        _write_note(self.spark, self.path, {"column": self.column, "prefix": self.prefix, "parts": self.parts, "tables": self.tables})

    @classmethod
    def open(cls, spark: SparkSession, path: str) -> TermIndex:
        note = _read_note(spark, path)
        return cls(spark, note["column"], path, note["prefix"], note["parts"], [], note["tables"])

    def _term(self):
        return F.concat(F.lit(self.prefix), F.col(self.column).cast("string"))

    def append(self, table_path: str, condition: str | None = None, part: str | None = None) -> None:
        """Index the table's rows; a part of the same name is replaced."""
        rows = self.spark.read.parquet(table_path).select("*", "_metadata.file_path", "_metadata.row_index", F.col("_metadata.file_modification_time").alias("modified"))
        rows = rows if condition is None else rows.where(condition)
        place = f"{self.path}/part-{part or uuid.uuid4().hex}"
        rows.where(F.col(self.column).isNotNull()).select(self._term().alias("term"), "file_path", "row_index", "modified").repartitionByRange("term").sortWithinPartitions("term").write.mode("overwrite").parquet(place)
        if place not in self.parts:
            self.parts.append(place)
        if table_path not in self.tables:
            self.tables.append(table_path)
        self.copy = None

    def remove(self, table_path: str, condition: str) -> None:
        """Tombstones for the rows where the condition holds; anti-joined when read."""
        gone = self.spark.read.parquet(table_path).select("*", "_metadata.file_path", "_metadata.row_index").where(condition)
        self.dead.append(materialize(gone.select("file_path", "row_index"), "tombstones"))
        self.copy = None

    def replace(self, table_path: str, condition: str, new_path: str) -> None:
        self.remove(table_path, condition)
        self.append(new_path)

    def rows(self) -> DataFrame:
        rows = self.spark.read.parquet(*self.parts)
        for d in self.dead:
            rows = rows.join(d, ["file_path", "row_index"], "left_anti")
        return rows

    def compact(self) -> None:
        merged = f"{self.path}/merged-{uuid.uuid4().hex}"
        self.rows().repartitionByRange("term").sortWithinPartitions("term").write.parquet(merged)
        self.parts, self.dead = [merged], []

    def match(self, table: DataFrame, terms: DataFrame) -> DataFrame:
        """Rows of the indexed table at the terms(term, distance[, path]), with these measures: terms to places,
        places to rows. Only files that hold a place are read, if there are at most MAX_FILES of them."""
        measures = [c for c in terms.columns if c not in ("term", "root")]
        places = materialize(self.rows().join(broadcast_if_small(materialize(terms.select("term", *measures), "terms"), 1_000_000), "term"), "places")
        files = [r[0] for r in places.select("file_path").distinct().limit(self.MAX_FILES + 1).collect()]
        placed = table.select("*", F.col("_metadata.file_path").alias("__file"), F.col("_metadata.row_index").alias("__row"), F.col("_metadata.file_modification_time").alias("__now"))
        if len(files) <= self.MAX_FILES:
            placed = placed.where(F.col("_metadata.file_path").isin(files))
        at = broadcast_if_small(places.select(F.col("file_path").alias("__file"), F.col("row_index").alias("__row"), "modified", *measures), 1_000_000)
        hits = placed.join(at, ["__file", "__row"])
        fresh = F.when(F.col("__now") != F.col("modified"), F.raise_error(F.concat(F.lit("index is older than "), "__file"))).otherwise(F.lit(True))
        return hits.where(fresh.cast("boolean")).drop("__file", "__row", "__now", "modified")

    def cluster(self) -> None:
        """A copy of the live rows sorted by term, in which a lookup reads few row groups and joins no places."""
        live = self.rows().select(F.col("term").alias("__term"), F.col("file_path").alias("__file"), F.col("row_index").alias("__row"))
        tables = [self.spark.read.parquet(t).select("*", F.col("_metadata.file_path").alias("__file"), F.col("_metadata.row_index").alias("__row")) for t in self.tables]
        rows = reduce(DataFrame.unionByName, tables).join(live, ["__file", "__row"]).drop("__file", "__row")
        self.copy = f"{self.path}/copy-{uuid.uuid4().hex}"
        rows.repartitionByRange("__term").sortWithinPartitions("__term").write.parquet(self.copy)

    def match_clustered(self, terms: DataFrame) -> DataFrame:
        """Like match, from the clustered copy."""
        if self.copy is None:
            raise ValueError("no clustered copy since the last change; call cluster()")
        wanted = materialize(terms.drop("root").withColumnRenamed("term", "__term"), "terms")
        low, high = wanted.agg(F.min("__term"), F.max("__term")).first()
        rows = self.spark.read.parquet(self.copy).where(F.col("__term").between(low, high))
        return rows.join(broadcast_if_small(wanted, 1_000_000), "__term").drop("__term")


def closure_view(ont: Ontology, rel: str, name: str) -> None:
    """A temporary view (child, ancestor, distance) of an expression's closure, for SQL text."""
    closure_rows(ont, None, rel, None).select("child", "ancestor", "distance").createOrReplaceTempView(name)
