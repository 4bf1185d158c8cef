"""The boolean operator over a column of terms, with distances and paths of the rows it keeps.

Mechanisms give one answer by different plans: `traverse` walks the ontology from the query term;
`closure_probe` tests each row's pair (term, query term) in a stored closure; `index` takes the terms from
the stored closure, their places from a term index and the rows from there; `per_term` walks up from
every distinct term; `in_subquery` is the table operator as a membership filter. A null term is neither
related nor unrelated; a term that the ontology doesn't know is unrelated."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from conceptframe.model import Ontology
from conceptframe.operators.expand import closure_rows
from conceptframe.plans.edges import canonical
from conceptframe.plans.relexpr import clauses_of

MODES = ("auto", "traverse", "closure_probe", "index", "per_term", "in_subquery")
_STORED = ("auto", "closure_probe", "index")


def choose(ont: Ontology, rel: str, term2: str, store=None, index=None) -> str:
    """The mechanism that `auto` takes: the index where closure and index are at hand, a lookup where the
    closure holds the whole answer, else a traversal. None of them scans more than the next one."""
    root = _canonical_term(ont, term2)
    if store is None or not all(store.holds(c.key, root) for c in clauses_of(rel, ont.aliases)):
        return "traverse"
    return "index" if index is not None else "lookup"


def related(ont: Ontology, rel: str, term2: str, measures: str = "none", store=None, mode: str = "auto") -> DataFrame:
    """term, distance[, path, distances, paths]: what is below term2. measures: none, best or all."""
    rows = closure_rows(ont, None, rel, _canonical_term(ont, term2), paths=measures, store=store if mode in _STORED else None)
    rows = rows.select(F.col("child").alias("term"), "distance", "path")
    if measures == "all":
        best = F.min(F.struct("distance", "path"))
        rows = rows.groupBy("term").agg(best.alias("b"), F.sort_array(F.collect_list("distance")).alias("distances"), F.sort_array(F.collect_list("path")).alias("paths")).select("term", "b.distance", "b.path", "distances", "paths")
    elif measures == "none":
        rows = rows.select("term", "distance")
    if ont.same_as is not None:
        # a row may hold any member of a group of equal individuals; the hop between them costs nothing
        names = ont.same_as.select(F.col("member").alias("name"), F.col("canonical").alias("term"))
        rows = rows.join(names, "term", "left").withColumn("term", F.coalesce("name", "term")).drop("name")
    return rows


def _canonical_term(ont: Ontology, term: str) -> str:
    if ont.same_as is None:
        return term
    found = ont.same_as.where(F.col("member") == term).select("canonical").first()
    return found[0] if found else term


def sem_match(df: DataFrame, col: str, rel: str, term2: str, ont: Ontology, *, expect: int = 1, mode: str = "auto", store=None, index=None) -> DataFrame:
    """Rows of df whose term is (expect=1) or isn't (expect=0) related to term2. For `index`, df reads the
    files that the term index was made of."""
    if mode not in MODES:
        raise ValueError(f"mode {mode}; one of {MODES}")
    if mode in ("closure_probe", "index") and choose(ont, rel, term2, store) == "traverse":
        raise ValueError(f"{mode} needs a closure store that holds {rel} for {term2}")
    if mode == "index" and index is None:
        raise ValueError("index needs a term index")
    if mode == "closure_probe":
        return _probe(df, col, rel, _canonical_term(ont, term2), ont, store, expect)
    if expect and (mode == "index" or (mode == "auto" and choose(ont, rel, term2, store, index) == "index")):
        return index.match(df, related(ont, rel, term2, store=store, mode=mode)).drop("distance")
    hits = _walk_up(df, col, rel, term2, ont) if mode == "per_term" else related(ont, rel, term2, store=store, mode=mode).select("term").distinct()
    on = df[col] == hits["term"]
    return df.join(hits, on, "left_semi") if expect else df.where(df[col].isNotNull()).join(hits, on, "left_anti")


def _probe(df: DataFrame, col: str, rel: str, root: str, ont: Ontology, store, expect: int) -> DataFrame:
    """Every row tests its own pair in the closure of the relation, which isn't cut down to the query term."""
    asked = df.sparkSession.createDataFrame([(root,)], "__root string")
    rows = canonical(df.withColumn("__probe", F.col(col)), ont.same_as, "__probe").crossJoin(F.broadcast(asked))
    pairs = store.relation(rel).select(F.col("term").alias("__t"), F.col("root").alias("__r"))
    on = (F.col("__probe") == F.col("__t")) & (F.col("__root") == F.col("__r"))
    kept = rows.join(pairs, on, "left_semi") if expect else rows.where(F.col("__probe").isNotNull()).join(pairs, on, "left_anti")
    return kept.drop("__probe", "__root")


def _walk_up(df: DataFrame, col: str, rel: str, term2: str, ont: Ontology) -> DataFrame:
    """Ascends from every distinct term of the column, as an evaluation without any index does."""
    from conceptframe.plans import closure
    from conceptframe.plans.edges import edges_for, unbounded

    terms = df.select(F.col(col).alias("t")).where("t is not null").distinct()
    hits = terms
    for c in clauses_of(rel, ont.aliases):
        up = closure.swap(edges_for(c, ont))
        start = terms.join(up, F.col("t") == up["ancestor"]).select(F.col("t").alias("root"), F.col("child").alias("term"), F.lit(1).alias("distance"))
        reached = closure.seminaive(up, start) if unbounded(c, ont) else start
        hits = hits.join(reached.where(F.col("term") == term2).select(F.col("root").alias("t")).distinct(), "t", "left_semi")
    return hits.select(F.col("t").alias("term"))


def sem_flag(df: DataFrame, col: str, rel: str, term2: str, ont: Ontology, out: str) -> DataFrame:
    """df with an int column: 1 related, 0 not, null for a null term."""
    hits = related(ont, rel, term2).select(F.col("term").alias("__term")).distinct().withColumn("__hit", F.lit(1))
    flagged = df.join(hits, df[col] == hits["__term"], "left")
    return flagged.withColumn(out, F.when(F.col(col).isNotNull(), F.coalesce("__hit", F.lit(0)))).drop("__term", "__hit")


def sem_match_cols(left: DataFrame, lcol: str, rel: str, right: DataFrame, rcol: str, ont: Ontology, store=None) -> DataFrame:
    """Pairs of rows whose terms are related; two equi-joins with the closure of the relation."""
    pairs = closure_rows(ont, None, rel, None, store=store).select("child", "ancestor", "distance")
    return left.join(pairs, left[lcol] == pairs["child"]).join(right, F.col("ancestor") == right[rcol]).drop("child", "ancestor")


@dataclass(frozen=True)
class MatchFrame:
    """A table under several labelled matches; measures of a match are columns by its label."""

    df: DataFrame
    labels: dict[int, str] = field(default_factory=dict)

    def match(self, col: str, rel: str, term2: str, ont: Ontology, label: int | None = None, measures: str = "best", store=None, index=None) -> MatchFrame:
        """Keeps the rows that match. With a store that holds paths, measures come from its rows; with an
        index beside it the rows are fetched at their places (for the first match of a table only)."""
        if label is None:
            return replace(self, df=sem_match(self.df, col, rel, term2, ont, store=store, index=index))
        if label in self.labels:
            raise ValueError(f"label {label} is in use")
        name = f"__m_{label}"
        found = related(ont, rel, term2, measures, store)
        packed = F.struct(*[c for c in found.columns if c != "term"]).alias(name)
        if index is not None and choose(ont, rel, term2, store, index) == "index":
            return MatchFrame(index.match(self.df, found.select("term", packed)), self.labels | {label: name})
        facts = found.select(F.col("term").alias("__term"), packed)
        return MatchFrame(self.df.join(facts, self.df[col] == F.col("__term")).drop("__term"), self.labels | {label: name})

    def _fact(self, label: int, what: str):
        if label not in self.labels:
            raise KeyError(f"no match has label {label}")
        return F.col(f"{self.labels[label]}.{what}")

    def match_distance(self, label: int):
        return self._fact(label, "distance")

    def match_path(self, label: int):
        return self._fact(label, "path")

    def match_distance_all(self, label: int):
        return self._fact(label, "distances")

    def match_path_all(self, label: int):
        return self._fact(label, "paths")


def combine(how: str, first: DataFrame, second: DataFrame) -> DataFrame:
    """Set operations for a complex query term."""
    return {"intersect": lambda: first.intersect(second), "union": lambda: first.union(second).distinct(), "minus": lambda: first.subtract(second)}[how]()


def rank_by_distance(df: DataFrame, col: str, rel: str, term2: str, ont: Ontology, k: int, *tie: str) -> DataFrame:
    """The k nearest rows, by degree of match and then by the tie columns."""
    m = MatchFrame(df).match(col, rel, term2, ont, 1, measures="none")
    return m.df.withColumn("distance", m.match_distance(1)).drop("__m_1").orderBy("distance", *tie).limit(k)


__all__ = ["MatchFrame", "canonical", "combine", "rank_by_distance", "related", "sem_flag", "sem_match", "sem_match_cols"]
