"""Ontologies from documents and tables: RDF/XML of the standard vocabulary, N-Triples, edge lists; and the stored form."""

from __future__ import annotations

import hashlib

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from conceptframe.functions.runtime import arrow_map, materialize
from conceptframe.model import DISJOINT, SAME_AS, SUBCLASS, SUBPROPERTY, Ontology, Traits

_TRIPLE = r'^\s*(?:<([^>]*)>|(_:\S+))\s+<([^>]*)>\s+(?:<([^>]*)>|(_:[^\s.]+(?:\.+[^\s.]+)*)|"((?:[^"\\]|\\.)*)"(?:@[A-Za-z0-9-]+|\^\^<[^>]*>)?)\s*\.\s*(?:#.*)?$'
_XML = "`_rdf:about` string, rel array<struct<`_name`: string, `_rdf:resource`: string>>"


def load_edges(df: DataFrame, name: str, properties: dict[str, Traits], acyclic: bool = False) -> Ontology:
    """df(child, relation, ancestor); rows with a null are refused by leaving them out."""
    return Ontology(name, df.select("child", "relation", "ancestor").na.drop().distinct(), properties, acyclic=acyclic)


def triples_of(spark: SparkSession, path: str) -> DataFrame:
    """subject, predicate, object, literal (whether the object is one) of N-Triples; blank nodes keep their label. Raises at a line that is no triple."""
    lines = spark.read.text(path).where(~F.col("value").rlike(r"^\s*(#|$)"))
    part = lambda i: F.regexp_extract("value", _TRIPLE, i)
    bad = F.raise_error(F.concat(F.lit("not a triple: "), F.col("value"))).cast("string")
    subject = F.when(~F.col("value").rlike(_TRIPLE), bad).otherwise(F.concat(part(1), part(2)))
    return lines.select(subject.alias("subject"), part(3).alias("predicate"), F.concat(part(4), part(5), part(6)).alias("object"), ((part(4) == "") & (part(5) == "")).alias("literal"))


def load_ntriples(spark: SparkSession, path: str, name: str, properties: dict[str, Traits]) -> Ontology:
    return load_edges(triples_of(spark, path).select(F.col("subject").alias("child"), F.col("predicate").alias("relation"), F.col("object").alias("ancestor")), name, properties)


def to_rdf_xml(ont: Ontology) -> DataFrame:
    """One element of RDF/XML a term, as a column of text."""
    quote = lambda c: F.replace(F.replace(F.replace(F.replace(c, F.lit("&"), F.lit("&amp;")), F.lit("<"), F.lit("&lt;")), F.lit(">"), F.lit("&gt;")), F.lit('"'), F.lit("&quot;"))
    link = F.concat(F.lit('<rel name="'), quote(F.col("relation")), F.lit('" rdf:resource="'), quote(F.col("ancestor")), F.lit('"/>'))
    by_term = ont.edges.groupBy("child").agg(F.sort_array(F.collect_list(link)).alias("links"))
    return by_term.select(F.concat(F.lit('<rdf:Description rdf:about="'), quote(F.col("child")), F.lit('">'), F.array_join("links", ""), F.lit("</rdf:Description>")).alias("value"))


def load_rdf_xml(elements: DataFrame, name: str, properties: dict[str, Traits]) -> Ontology:
    """elements(value): description elements, one a row; the schema is given, never inferred."""
    read = elements.select(F.from_xml("value", _XML, {"attributePrefix": "_"}).alias("x"))
    flat = read.select(F.coalesce("x.`_rdf:about`", F.raise_error("an element that isn't of this form; see load_owl").cast("string")).alias("child"), F.explode(F.coalesce("x.rel", F.array(F.raise_error("an element without relations of this form; see load_owl").cast("struct<_name:string,`_rdf:resource`:string>")))).alias("r"))
    return load_edges(flat.select("child", F.col("r._name").alias("relation"), F.col("r.`_rdf:resource`").alias("ancestor")), name, properties)


RDF, RDFS, OWL = "http://www.w3.org/1999/02/22-rdf-syntax-ns#", "http://www.w3.org/2000/01/rdf-schema#", "http://www.w3.org/2002/07/owl#"
_XML_BASE = "{http://www.w3.org/XML/1998/namespace}base"
#: Fixed values of the standard vocabulary: relations, property traits, facts of a restriction, and what says nothing about edges.
_RELATIONS = {RDFS + "subClassOf": SUBCLASS, RDFS + "subPropertyOf": SUBPROPERTY, OWL + "disjointWith": DISJOINT, OWL + "sameAs": SAME_AS, RDF + "type": "TYPE"}
_TRAITS = {OWL + "SymmetricProperty": "symmetric", OWL + "TransitiveProperty": "transitive", OWL + "FunctionalProperty": "functional", OWL + "InverseFunctionalProperty": "inverse_functional"}
_PROPERTIES = {OWL + "ObjectProperty", OWL + "DatatypeProperty", RDF + "Property", *_TRAITS}
_KINDS = {OWL + "Class", RDFS + "Class", OWL + "Ontology", OWL + "NamedIndividual", OWL + "Restriction", OWL + "Thing"}
_FACTS = {OWL + "minCardinality": ("min_card",), OWL + "maxCardinality": ("max_card",), OWL + "cardinality": ("min_card", "max_card"), OWL + "someValuesFrom": ("some_from",), OWL + "allValuesFrom": ("all_from",)}
_NOTES = {RDFS + "label", RDFS + "comment", RDFS + "seeAlso", RDFS + "isDefinedBy", OWL + "versionInfo"}


def xml_triples(document: str) -> list[tuple[str, str, str, bool]]:
    """Triples of an RDF/XML document: (subject, predicate, object, literal). Raises on what isn't read."""
    from xml.etree import ElementTree

    out: list[tuple[str, str, str, bool]] = []
    attribute = lambda e, n: e.get(f"{{{RDF}}}{n}")
    uri = lambda tag: "".join(tag[1:].split("}", 1)) if tag.startswith("{") else tag
    fresh = iter(range(1 << 62))

    def node(e, base: str) -> str:
        base = e.get(_XML_BASE, base)
        about, ident, blank = attribute(e, "about"), attribute(e, "ID"), attribute(e, "nodeID")
        subject = full(about, base) if about is not None else f"{base}#{ident}" if ident is not None else f"_:{blank}" if blank is not None else f"_:x {next(fresh)}"
        if uri(e.tag) != RDF + "Description":
            out.append((subject, RDF + "type", uri(e.tag), False))
        for k, v in e.attrib.items():
            if not k.startswith("{http://www.w3.org/XML/") and uri(k) not in (RDF + "about", RDF + "ID", RDF + "nodeID"):
                out.append((subject, uri(k), v, uri(k) != RDF + "type"))
        for p in e:
            if attribute(p, "parseType") is not None or uri(p.tag) == RDF + "li":
                raise ValueError(f"can't read {uri(p.tag)} of {subject}: collections and literals of XML")
            resource, blank = attribute(p, "resource"), attribute(p, "nodeID")
            if resource is not None or blank is not None:
                out.append((subject, uri(p.tag), full(resource, p.get(_XML_BASE, base)) if resource is not None else f"_:{blank}", False))
            elif len(p) > 1:
                raise ValueError(f"can't read {uri(p.tag)} of {subject}: several values")
            else:
                out.append((subject, uri(p.tag), node(p[0], base), False) if len(p) else (subject, uri(p.tag), p.text or "", True))
        return subject

    def full(ref: str, base: str) -> str:
        return base + ref if ref.startswith("#") or not ref else ref

    top = ElementTree.fromstring(document)
    for e in top if uri(top.tag) == RDF + "RDF" else [top]:
        node(e, top.get(_XML_BASE, ""))
    return out


def load_owl(triples: DataFrame, name: str, acyclic: bool = False, names: dict[str, str] | None = None) -> tuple[Ontology, DataFrame]:
    """triples(subject, predicate, object, literal) of the standard vocabulary -> ontology, restrictions
    (node, property, min_card, max_card, some_from, all_from), where a restriction's node is a class in
    the edges. Properties, traits and their rules are few and are collected. names: property -> name.
    Raises on vocabulary of the standard that isn't read, and on facts of undeclared properties."""
    t = materialize(triples.where(~F.col("predicate").isin(sorted(_NOTES))), "triples")
    short = lambda c: (names or {}).get(c, c)
    schema = {RDFS + "subPropertyOf", OWL + "inverseOf", RDFS + "domain", RDFS + "range"}
    rules = t.where(F.col("predicate").isin(sorted(schema)) | ((F.col("predicate") == RDF + "type") & F.col("object").isin(sorted(_PROPERTIES)))).collect()
    facts: dict[str, dict] = {}
    for r in rules:
        facts.setdefault(r.subject, {})
        if r.predicate in (RDFS + "subPropertyOf", OWL + "inverseOf"):
            facts.setdefault(r.object, {})
        elif r.predicate in (RDFS + "domain", RDFS + "range"):
            facts[r.subject][r.predicate.removeprefix(RDFS)] = r.object
        elif r.object in _TRAITS:
            facts[r.subject][_TRAITS[r.object]] = True
    sub = frozenset((short(r.subject), short(r.object)) for r in rules if r.predicate == RDFS + "subPropertyOf")
    inverse = frozenset(p for r in rules if r.predicate == OWL + "inverseOf" for p in ((short(r.subject), short(r.object)), (short(r.object), short(r.subject))))
    known = set(facts) | set(_RELATIONS) | set(_FACTS) | schema | {OWL + "onProperty"}
    standard = (F.col("predicate") == RDF + "type") & F.col("object").rlike(f"^({RDF}|{RDFS}|{OWL})") & ~F.col("object").isin(sorted(_KINDS | _PROPERTIES))
    if unread := t.where(~F.col("predicate").isin(sorted(known)) | standard).select("subject", "predicate", "object").limit(5).collect():
        raise ValueError(f"can't read {[tuple(r) for r in unread]}")
    value = lambda p, kind: F.max(F.when(F.col("predicate").isin([k for k, v in _FACTS.items() if p in v]), F.col("object"))).cast(kind).alias(p)
    on = t.where(F.col("predicate").isin(OWL + "onProperty", *_FACTS)).groupBy(F.col("subject").alias("node"))
    label = lambda c: F.coalesce(F.element_at(F.create_map(*[F.lit(x) for f in sorted(facts) for x in (f, short(f))]), c), c) if facts else c
    restrictions = on.agg(label(F.max(F.when(F.col("predicate") == OWL + "onProperty", F.col("object")))).alias("property"), value("min_card", "int"), value("max_card", "int"), value("some_from", "string"), value("all_from", "string"))
    vocabulary = F.create_map(*[F.lit(x) for pair in (_RELATIONS | {f: short(f) for f in facts}).items() for x in pair])
    edges = t.where(F.col("predicate").isin(sorted(set(facts) | set(_RELATIONS))) & ~((F.col("predicate") == RDF + "type") & F.col("object").isin(sorted(_KINDS | _PROPERTIES))))
    properties = {short(f): Traits(**v) for f, v in facts.items()} | {"TYPE": Traits()}
    shown = edges.select(F.when(F.col("predicate") == RDFS + "subPropertyOf", label(F.col("subject"))).otherwise(F.col("subject")).alias("child"), F.element_at(vocabulary, F.col("predicate")).alias("relation"), F.when(F.col("predicate") == RDFS + "subPropertyOf", label(F.col("object"))).otherwise(F.col("object")).alias("ancestor"))
    ont = Ontology(name, shown.na.drop().distinct(), properties, sub, inverse, acyclic=acyclic)
    return ont, restrictions


#: Fixed name space of properties in documents that this package writes.
HERE = "urn:conceptframe:"


def to_owl_xml(ont: Ontology) -> DataFrame:
    """A column of at most 64 documents of RDF/XML, each with the properties and their traits, and a part of the facts by property elements."""
    declared = []
    kinds = {v: k.removeprefix(OWL) for k, v in _TRAITS.items()}
    for n, t in sorted(ont.properties.items()):
        types = "".join(f'<rdf:type rdf:resource="{OWL}{kinds[k]}"/>' for k in kinds if getattr(t, k))
        declared.append(f'<owl:ObjectProperty rdf:about="{HERE}{n}">{types}</owl:ObjectProperty>')
    head = f'<rdf:RDF xmlns:rdf="{RDF}" xmlns:owl="{OWL}" xmlns:p="{HERE}">{"".join(declared)}'
    quote = lambda c: F.replace(F.replace(F.replace(F.replace(c, F.lit("&"), F.lit("&amp;")), F.lit("<"), F.lit("&lt;")), F.lit(">"), F.lit("&gt;")), F.lit('"'), F.lit("&quot;"))
    link = F.concat(F.lit("<p:"), F.col("relation"), F.lit(' rdf:resource="'), quote(F.col("ancestor")), F.lit('"/>'))
    element = F.concat(F.lit('<rdf:Description rdf:about="'), quote(F.col("child")), F.lit('">'), link, F.lit("</rdf:Description>"))
    parts = ont.edges.select(element.alias("e"), F.pmod(F.xxhash64("child"), F.lit(64)).alias("part")).groupBy("part").agg(F.array_join(F.sort_array(F.collect_list("e")), "").alias("body"))
    return parts.select(F.concat(F.lit(head), "body", F.lit("</rdf:RDF>")).alias("value"))


def document_triples(documents: DataFrame) -> DataFrame:
    """documents(value), each read whole by one task -> triples; labels of blank nodes hold within a document."""

    def run(batches):
        for batch in batches:
            for text in batch.column(0).to_pylist():
                scope = hashlib.md5(text.encode()).hexdigest()
                name = lambda v, scope=scope: f"{v} {scope}" if v.startswith("_:") else v
                rows = [(name(s), p, o if is_literal else name(o), is_literal) for s, p, o, is_literal in xml_triples(text)]
                yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate([pa.string()] * 3 + [pa.bool_()])], ["subject", "predicate", "object", "literal"])

    return documents.select("value").transform(arrow_map, run, "subject string, predicate string, object string, literal boolean")


def load_owl_xml(spark: SparkSession, path: str, name: str, **more) -> tuple[Ontology, DataFrame]:
    """RDF/XML documents below path, one a file."""
    return load_owl(document_triples(spark.read.text(path, wholetext=True)), name, **more)


def catalog(*ontologies: Ontology) -> DataFrame:
    """The public part of what is stored: name, terms and edges of each ontology."""
    parts = [o.edges.agg(F.count("*").alias("n_edges")).join(F.broadcast(o.terms().agg(F.count("*").alias("n_terms")))).select(F.lit(o.name).alias("name"), "n_terms", "n_edges") for o in ontologies]
    out = parts[0]
    for p in parts[1:]:
        out = out.union(p)
    return out


def restriction_classes(restrictions: DataFrame) -> DataFrame:
    """restrictions(property, min_card, max_card, some_from, all_from) with the name of the class that
    each one defines; equal restrictions share one."""
    facts = ["property", "min_card", "max_card", "some_from", "all_from"]
    named = F.concat(F.lit("class:"), F.md5(F.to_json(F.struct(*facts), {"ignoreNullFields": "false"})))
    return restrictions.select(named.alias("class_name"), *facts).distinct()
