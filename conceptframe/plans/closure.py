"""Reachability: traversal from given seeds and full closures, with distances and paths.

Rows are (root, term, distance): root is the ancestor end, distance counts edges. A pair of a term
with itself appears only for a non-empty cycle. Three ways to compute pairs: one recursive statement
(for few edges known to be acyclic: it counts routes, and the session caps its rows unless it is asked for by name, and its levels), a
loop over deltas that keeps each pair, with its best path if asked, at its first round, and squaring, which takes a logarithmic
number of rounds; a naive loop serves as a baseline."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from conceptframe.functions.runtime import materialize, scratch_path

LEVELS = 1000


def _start(edges: DataFrame, root: str | None, with_path: bool) -> DataFrame:
    first = edges if root is None else edges.where(F.col("ancestor") == root)
    path = [F.array("ancestor", "child").alias("path")] if with_path else []
    return first.select(F.col("ancestor").alias("root"), F.col("child").alias("term"), F.lit(1).alias("distance"), *path)


def recursive(edges: DataFrame, start: DataFrame, depth: int | None = None, simple: bool = False, uncapped: bool = False) -> DataFrame:
    """One recursive statement over (child, ancestor) edges; with simple, rows carry simple paths. The session
    caps its rows; uncapped is for edges that are known to be acyclic."""
    path, grow = (", path", ", concat(r.path, array(e.child))") if simple else ("", "")
    bound = f"r.distance < {depth}" if depth else "true"
    if simple:
        bound += " and r.term <> r.root and (e.child = r.root or not array_contains(r.path, e.child))"
    return start.sparkSession.sql(
        f"with recursive r(root, term, distance{path}) max recursion level {LEVELS} as (select root, term, distance{path} from {{start}} "
        f"union all select r.root, e.child, r.distance + 1{grow} from r join {{edges}} e on e.ancestor = r.term where {bound}) select * from r{' limit all' if uncapped else ''}",
        start=start, edges=edges,
    )


def within_caps(edges: DataFrame) -> bool:
    """Whether counts prove that the recursive statement ends below its caps. If no child has two
    ancestors, a term and a length fix a route, and neither length nor terms exceed the edges."""
    cap = int(edges.sparkSession.conf.get("spark.sql.cteRecursionRowLimit", "1000000"))
    few = edges.limit(LEVELS)
    if (n := few.count()) >= LEVELS - 1 or 0 <= cap <= n * n:
        return False
    return edges.groupBy("child").count().where("count > 1").isEmpty()


class _Rounds:
    """The rows of all rounds, each written once; what is known is one scan, however many rounds."""

    def __init__(self, first: DataFrame, name: str):
        self.spark, self.schema, self.folder, self.paths = first.sparkSession, first.schema, scratch_path(first.sparkSession, name), []
        self.delta = self.add(first)

    def add(self, rows: DataFrame) -> DataFrame:
        self.paths.append(f"{self.folder}/{len(self.paths)}")
        rows.write.parquet(self.paths[-1])
        self.delta = self.spark.read.schema(self.schema).parquet(self.paths[-1])
        return self.delta

    def known(self) -> DataFrame:
        return self.spark.read.schema(self.schema).parquet(*self.paths)


def shortest(rows: DataFrame) -> DataFrame:
    return rows.groupBy("root", "term").agg(F.min("distance").alias("distance"))


def seminaive(edges: DataFrame, start: DataFrame, depth: int | None = None) -> DataFrame:
    """Breadth-first rounds: a pair's first appearance has its least distance, and is kept. Each
    round is one join and one anti join; the delta is written, so lineage doesn't grow."""
    edges = materialize(edges, "edges")
    rounds, level = _Rounds(shortest(start), "closure"), 1
    while depth is None or level < depth:
        level += 1
        delta = rounds.delta
        reached = delta.join(edges, delta["term"] == edges["ancestor"]).select("root", F.col("child").alias("term")).distinct()
        if rounds.add(reached.join(rounds.known(), ["root", "term"], "left_anti").withColumn("distance", F.lit(level))).isEmpty():
            break
    return rounds.known()


def naive(edges: DataFrame, start: DataFrame) -> DataFrame:
    """Baseline: join everything known with the edges until nothing changes."""
    known, n = materialize(shortest(start), "naive"), -1
    while (now := known.count()) != n:
        n = now
        step = known.join(edges, known["term"] == edges["ancestor"]).select("root", F.col("child").alias("term"), (F.col("distance") + 1).alias("distance"))
        known = materialize(shortest(known.union(step)), "naive")
    return known


def doubling(edges: DataFrame) -> DataFrame:
    """Full closure by squaring under least distance; stops when neither pairs nor distances change."""
    known, mark = materialize(shortest(_start(edges, None, False)), "doubling"), None
    while (now := known.agg(F.count("*"), F.sum("distance")).first()) != mark:
        mark = now
        left, right = known.alias("l"), known.alias("r")
        step = left.join(right, F.col("l.term") == F.col("r.root")).select("l.root", "r.term", (F.col("l.distance") + F.col("r.distance")).alias("distance"))
        known = materialize(shortest(known.union(step)), "doubling")
    return known


def swap(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("ancestor").alias("child"), F.col("child").alias("ancestor"))


def pairs(edges: DataFrame, root: str | None = None, transitive: bool = True, acyclic: bool = False, strategy: str = "auto") -> DataFrame:
    """(root, term, distance) below one root, or below all."""
    start = _start(edges, root, False)
    if not transitive:
        return shortest(start)
    if strategy == "auto":
        strategy = "recursive" if acyclic and within_caps(edges) else "seminaive"
    if strategy == "doubling":
        found = doubling(edges)
        return found if root is None else found.where(F.col("root") == root)
    return {"recursive": lambda: shortest(recursive(edges, start, uncapped=acyclic)), "seminaive": lambda: seminaive(edges, start), "naive": lambda: naive(edges, start)}[strategy]()


def simple_paths(edges: DataFrame, root: str | None = None, transitive: bool = True, max_paths: int | None = None, max_depth: int | None = None) -> DataFrame:
    """(root, term, distance, path) with one row for each simple path, and for simple cycles at the root.

    Their number can be exponential; more than max_paths, or paths of more than max_depth edges, raise."""
    start = _start(edges, root, True)
    if not transitive:
        return start
    if max_paths is None and max_depth is None and within_caps(edges):
        return recursive(edges, start, simple=True)
    return path_rounds(edges, start, max_paths, max_depth)


def path_rounds(edges: DataFrame, start: DataFrame, max_paths: int | None = None, max_depth: int | None = None) -> DataFrame:
    """Simple paths in rounds: each round extends the paths of the last by one edge and is written."""
    edges = materialize(edges, "edges")
    rounds, level, total = _Rounds(start, "paths"), 1, 0
    while not rounds.delta.isEmpty():
        if max_depth is not None and level > max_depth:
            raise ValueError(f"paths of more than {max_depth} edges")
        if max_paths is not None and (total := total + rounds.delta.count()) > max_paths:
            raise ValueError(f"more than {max_paths} paths")
        level += 1
        r, e = rounds.delta.where("term <> root").alias("r"), edges.alias("e")
        grown = r.join(e, F.col("e.ancestor") == F.col("r.term")).where("e.child = r.root or not array_contains(r.path, e.child)")
        rounds.add(grown.select("r.root", F.col("e.child").alias("term"), (F.col("r.distance") + 1).alias("distance"), F.concat("r.path", F.array("e.child")).alias("path")))
    return rounds.known()


def best_rounds(edges: DataFrame, start: DataFrame, deep: bool = True, up: bool = False) -> DataFrame:
    """(root, term, distance, path) with the shortest path of each pair, of equal ones the smallest.

    A pair is kept at the round in which it appears, with the least path of that round: a shortest path
    that is least begins with least ones, so one path a pair and round is enough, however many there are.
    With `up`, edges and start are swapped and paths grow at their front, from the ancestor's end."""
    one = start.groupBy("root", "term").agg(F.min("distance").alias("distance"), F.min("path").alias("path"))
    if not deep:
        return one
    edges = materialize(edges, "edges")
    rounds, level = _Rounds(one, "best"), 1
    while not rounds.delta.isEmpty():
        level += 1
        r, e = rounds.delta.alias("r"), edges.alias("e")
        grown = F.concat(F.array("e.child"), "r.path") if up else F.concat("r.path", F.array("e.child"))
        reached = r.join(e, F.col("e.ancestor") == F.col("r.term")).select("r.root", F.col("e.child").alias("term"), grown.alias("path")).groupBy("root", "term").agg(F.min("path").alias("path"))
        fresh = reached.join(rounds.known().select("root", "term"), ["root", "term"], "left_anti")
        rounds.add(fresh.select("root", "term", F.lit(level).alias("distance"), "path"))
    return rounds.known()


def best_paths(paths: DataFrame) -> DataFrame:
    """The shortest path of each pair; of equal ones the smallest."""
    return paths.groupBy("root", "term").agg(F.min(F.struct("distance", "path")).alias("b")).select("root", "term", "b.distance", "b.path")
