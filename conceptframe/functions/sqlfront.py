"""SQL text with semantic conditions.

sem_sql reads a statement and finds, outside strings and comments, SEM_MATCH(column, 'relation', 'term',
'ontology'[, label]). Followed by = 1 or = 0 it is a condition, which may stand wherever a subquery
condition may, under OR as well, and becomes a membership test over a view of the terms below the query
term. By itself it is a number, 1 related, 0 not, null for a null term, which may stand in a select list,
an ordering or a comparison. MATCH_DISTANCE(label) and MATCH_PATH(label) become lookups in the view."""

from __future__ import annotations

import re
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from conceptframe.functions.runtime import ship_package
from conceptframe.model import Ontology
from conceptframe.operators.match import choose, related
from conceptframe.plans.relexpr import clauses_of

_SKIP = r"'(?:[^']|'')*'|--[^\n]*|/\*.*?\*/"
_STR = r"'((?:[^']|'')*)'"
_CALL = re.compile(rf"({_SKIP})|\bSEM_MATCH\s*\(\s*([\w.`]+)\s*,\s*{_STR}\s*,\s*{_STR}\s*,\s*{_STR}\s*(?:,\s*(\d+)\s*)?\)(?:\s*=\s*([01])(?![\w.]))?|\b(SEM_MATCH)\b", re.IGNORECASE | re.DOTALL)
_MEASURE = re.compile(rf"({_SKIP})|\bMATCH_(DISTANCE|PATH)\s*\(\s*(\d+)\s*\)|\b(MATCH_(?:DISTANCE|PATH))\b", re.IGNORECASE | re.DOTALL)


def sem_sql(spark: SparkSession, text: str, ontologies: dict[str, Ontology], args: dict | None = None, stores: dict | None = None) -> DataFrame:
    """stores: closure stores by name of ontology, used where they hold the answer."""
    labels: dict[str, tuple[str, str]] = {}
    with_path = {m[3] for m in _MEASURE.finditer(text) if m[2] and m[2].upper() == "PATH"}

    def unquote(s: str) -> str:
        return s.replace("''", "'")

    def call(m: re.Match) -> str:
        if m[1]:
            return m[0]
        if m[8]:
            raise ValueError(f"can't read {m[8]} at position {m.start()}")
        column, rel, term, name, label, expect = m[2], unquote(m[3]), unquote(m[4]), unquote(m[5]), m[6], m[7]
        if name not in ontologies:
            raise ValueError(f"no ontology {name!r} (position {m.start()})")
        view = f"sem_{uuid.uuid4().hex}"
        found = related(ontologies[name], rel, term, "best" if label in with_path else "none", (stores or {}).get(name))
        path = F.col("path") if label in with_path else F.lit(None).cast("string")
        found.groupBy("term").agg(F.min(F.struct("distance", path.alias("path"))).alias("b")).select("term", "b.*").createOrReplaceTempView(view)
        if label:
            if label in labels:
                raise ValueError(f"label {label} is in use (position {m.start()})")
            labels[label] = (view, column)
        if expect == "1":
            return f"{column} IN (SELECT term FROM {view})"
        if expect == "0":
            return f"({column} IS NOT NULL AND NOT EXISTS (SELECT 1 FROM {view} __s WHERE __s.term = {column}))"
        return f"(CASE WHEN {column} IS NULL THEN NULL ELSE coalesce((SELECT max(1) FROM {view} __s WHERE __s.term = {column}), 0) END)"

    def measure(m: re.Match) -> str:
        if m[1]:
            return m[0]
        if m[4]:
            raise ValueError(f"can't read {m[4]} at position {m.start()}")
        if m[3] not in labels:
            raise ValueError(f"no SEM_MATCH has label {m[3]} (position {m.start()})")
        view, column = labels[m[3]]
        return f"(SELECT max(__d.{m[2].lower()}) FROM {view} __d WHERE __d.term = {column})"

    return spark.sql(_MEASURE.sub(measure, _CALL.sub(call, text)), args=args or {})


def register_table_function(ont: Ontology, rel: str, name: str) -> None:
    """A SQL table function name(term2) over the relation's closure: child, ancestor, distance."""
    from conceptframe.operators.expand import closure_rows

    spark, view = ont.spark, f"{name}_rows"
    closure_rows(ont, None, rel, None).select("child", "ancestor", "distance").createOrReplaceTempView(view)
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}(term2 STRING) RETURNS TABLE (child STRING, ancestor STRING, distance INT) RETURN SELECT child, ancestor, distance FROM {view} WHERE ancestor = term2")


class RelClauses:
    """Rows of the table function rel_clauses(expression): what each clause may follow."""

    def eval(self, expression: str):
        for i, c in enumerate(clauses_of(expression)):
            for n in sorted(c.positive):
                yield i + 1, c.key, n, False
            for n in sorted(c.negative or ()):
                yield i + 1, c.key, n, True


def register_rel_clauses(spark: SparkSession, name: str = "rel_clauses") -> None:
    """The clauses of a relation expression as a SQL table function: clause, key, relation, negated."""
    ship_package(spark)
    spark.udtf.register(name, udtf(RelClauses, returnType="clause int, key string, relation string, negated boolean"))


def explain_match(ont: Ontology, rel: str, term2: str | None = None, store=None, index=None) -> str:
    """The clauses of an expression, what each may follow, and the mechanism that `auto` takes."""
    from conceptframe.plans.edges import universe, unbounded

    lines = []
    for c in clauses_of(rel, ont.aliases):
        stored = store is not None and store.holds(c.key, term2)
        lines.append(f"{c.key}: follows {sorted(c.names(universe(ont)))}, {'any number of' if unbounded(c, ont) else 'one'} hops, {'stored' if stored else 'traversed'}")
    if term2 is not None:
        lines.append(f"mechanism: {choose(ont, rel, term2, store, index)}")
    return "\n".join(lines)
