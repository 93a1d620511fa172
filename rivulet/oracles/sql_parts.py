"""SQL building blocks: triples of the tables, ontologies as values, closures by recursion, saturation with births.

A triple's birth is the first batch after which it holds: of a given triple the batch that brings it, of a derived one the latest
birth among its premises, the earliest over all derivations. So the store after batch b is what was born by b.
"""

from __future__ import annotations

from ..mapping.ontology import ONTOLOGY
from ..mapping.workload import prior_count, schema_slices

CENTS = "CAST(CAST(round({} * 100) AS BIGINT) AS VARCHAR)"
#: Of every table: subject, and (predicate, object, kind) of its triples.
PARTS = {
    "nation": ("'n:nation/' || n_nationkey", [("'p:inRegion'", "'n:region/' || n_regionkey", "iri")]),
    "customer": ("'n:cust/' || c_custkey", [("'rdf:type'", "'c:Segment_' || c_mktsegment", "iri"), ("'p:livesIn'", "'n:nation/' || c_nationkey", "iri"), ("'p:balanceCents'", CENTS.format("c_acctbal"), "lit")]),
    "supplier": ("'n:supp/' || s_suppkey", [("'p:basedIn'", "'n:nation/' || s_nationkey", "iri"), ("'p:balanceCents'", CENTS.format("s_acctbal"), "lit")]),
    "part": ("'n:part/' || p_partkey", [("'rdf:type'", "'c:Brand_' || replace(p_brand, 'Brand#', '')", "iri"), ("'rdf:type'", "'c:PartType_' || p_type", "iri"), ("'p:priceCents'", CENTS.format("p_retailprice"), "lit")]),
    "orders": ("'n:ord/' || o_orderkey", [("'rdf:type'", "'c:OrderStatus_' || o_orderstatus", "iri"), ("'p:placedBy'", "'n:cust/' || o_custkey", "iri"), ("'p:orderCents'", CENTS.format("o_totalprice"), "lit")]),
    "lineitem": ("'n:li/' || l_orderkey || '-' || l_linenumber || '-' || l_partkey || '-' || l_suppkey", [("'rdf:type'", "'c:Return_' || l_returnflag", "iri"), ("'p:lineOf'", "'n:ord/' || l_orderkey", "iri"), ("'p:hasPart'", "'n:part/' || l_partkey", "iri"), ("'p:suppliedBy'", "'n:supp/' || l_suppkey", "iri")]),
    "events": ("'n:ev/' || event_id", [("'rdf:type'", "'c:Event_' || event_type", "iri"), ("'p:performedBy'", "'n:cust/' || user_id", "iri"), ("'p:eventCents'", CENTS.format("value"), "lit")]),
    "documents": ("'n:doc/' || doc_id", [("'rdf:type'", "'c:Doc_' || lang", "iri"), ("'p:fromSource'", "'n:src/' || source", "iri")]),
    "labels": ("'n:doc/' || doc_id", [("'rdf:type'", "CASE WHEN quality = 1 THEN 'c:QualityDoc' END", "iri"), ("'rdf:type'", "CASE WHEN toxic = 1 THEN 'c:ToxicDoc' END", "iri")]),
    "pages": ("'n:page/' || page_id", [("'p:hostedOn'", "'n:host/' || regexp_extract(url, '^[a-zA-Z]+://([^/:?#]+)', 1)", "iri")]),
    "conversations": ("'n:turn/' || conv_id || '-' || turn", [("'p:turnOf'", "'n:conv/' || conv_id", "iri"), ("'p:spokenAs'", "'n:role/' || role", "iri")]),
    "embeddings": ("'n:vec/' || vec_id", [("'rdf:type'", "'c:Cluster_' || label", "iri")]),
}
STAR = ("nation", "customer", "supplier", "part", "orders", "lineitem")
ALL = (*STAR, "events")
TYPE, SC, SP, DOM, RNG = "'rdf:type'", "'rdfs:subClassOf'", "'rdfs:subPropertyOf'", "'rdfs:domain'", "'rdfs:range'"


def values(rows: list[tuple], names: str) -> str:
    lit = lambda x: str(x) if isinstance(x, int) else "'" + x.replace("'", "''") + "'"
    return f"(SELECT * FROM (VALUES {', '.join('(' + ', '.join(map(lit, r)) + ')' for r in rows)}) AS t({names}))"


def given(tables: tuple[str, ...], event_birth: str = "0") -> str:
    """CTE d0(s, p, o, k, b)."""
    parts = []
    for t in tables:
        s, own = PARTS[t]
        parts += [f"SELECT {s} AS s, {p} AS p, {o} AS o, '{k}' AS k, CAST({event_birth if t == 'events' else '0'} AS BIGINT) AS b FROM {t}" for p, o, k in own]
    return f"d0 AS (SELECT s, p, o, k, min(b) AS b FROM ({' UNION ALL '.join(parts)}) WHERE s IS NOT NULL AND o IS NOT NULL GROUP BY s, p, o, k)"


def closure(schema: list[tuple[str, str, str, int]]) -> str:
    """CTEs e (asserted) and cl (closed): s, p, o, b."""
    return closure_of(values(schema, "s, p, o, b"))


def closure_of(asserted: str) -> str:
    """The same of a subquery (s, p, o, b)."""
    return f"""e AS {asserted},
        up AS (SELECT s, p, o, b FROM e WHERE p IN ({SC}, {SP}) UNION SELECT up.s, up.p, e.o, greatest(up.b, e.b) FROM up JOIN e ON up.o = e.s AND up.p = e.p),
        cl AS (SELECT s, p, o, CAST(min(b) AS BIGINT) AS b FROM (SELECT * FROM up UNION ALL SELECT s, p, o, b FROM e) GROUP BY s, p, o)"""


def saturation(literals: bool = False) -> str:
    """CTEs up to sat(s, p, o, k, b) from d0 and cl."""
    skip = "" if literals else " AND d.k <> 'lit'"
    made = lambda base, rules: f"(SELECT s, p, o, k, min(b) AS b FROM (SELECT * FROM {base} UNION ALL {' UNION ALL '.join(rules)}) GROUP BY s, p, o, k)"
    seven = f"SELECT d.s, c.o AS p, d.o, d.k, greatest(d.b, c.b) FROM d0 d JOIN cl c ON c.p = {SP} AND c.s = d.p"
    two = f"SELECT d.s, {TYPE} AS p, c.o, 'iri', greatest(d.b, c.b) FROM d7 d JOIN cl c ON c.p = {DOM} AND c.s = d.p"
    three = f"SELECT d.o, {TYPE} AS p, c.o, 'iri', greatest(d.b, c.b) FROM d7 d JOIN cl c ON c.p = {RNG} AND c.s = d.p{skip}"
    nine = f"SELECT d.s, {TYPE} AS p, c.o, 'iri', greatest(d.b, c.b) FROM d23 d JOIN cl c ON c.p = {SC} AND c.s = d.o WHERE d.p = {TYPE}"
    return f"d7 AS {made('d0', [seven])}, d23 AS {made('d7', [two, three])}, sat AS {made('d23', [nine])}"


def at_once(rows: list[tuple[str, str, str]] = ONTOLOGY, tables: tuple[str, ...] = ALL, literals: bool = False) -> str:
    """WITH clause of a saturation in which all is known from the start."""
    return f"WITH RECURSIVE {given(tables)}, {closure([(*r, 0) for r in rows])}, {saturation(literals)}"


def drip(percent: int, n: int) -> list[tuple[str, str, str, int]]:
    return [(*r, b) for b, part in enumerate(schema_slices(ONTOLOGY, prior_count(percent), n)) for r in part]


def streamed(percent: int = 25, n: int = 15, tables: tuple[str, ...] = ALL) -> str:
    """WITH clause of a workload of an initial chunk and n slices of the events and of the schema."""
    birth = f"1 + event_id * {n} // (SELECT count(*) FROM events)"
    return f"WITH RECURSIVE {given(tables, birth)}, {closure(drip(percent, n))}, {saturation()}"


def sized(i: int) -> str:
    """WITH clause of the workload with batches of i units."""
    n = -(-28 // i)
    birth = f"1 + least(event_id * 28 // ({i} * (SELECT count(*) FROM events)), {n - 1})"
    return f"WITH RECURSIVE {given(ALL, birth)}, {closure(drip(25, n))}, {saturation()}"


KEYED = f"(SELECT CASE WHEN p = {TYPE} THEN 'o' ELSE 'p' END AS kind, CASE WHEN p = {TYPE} THEN o ELSE p END AS key, * FROM sat)"
#: Keys that the new schema triples of a batch read.
NST_KEYS = f"(SELECT DISTINCT b AS batch_id, CASE WHEN p = {SC} THEN 'o' ELSE 'p' END AS kind, s AS key FROM cl)"
TRIPLES = "SELECT s, p, o FROM sat"
DIGEST = "SELECT p, count(*) AS n, CAST(sum(CAST('0x' || substr(md5(s || '|' || p || '|' || o), 1, 8) AS BIGINT)) AS BIGINT) AS h FROM sat GROUP BY p"


def _present(parts: list[str]) -> str:
    return f"(SELECT DISTINCT s, p, o, 0 AS b FROM ({' UNION ALL '.join(parts)}) t(s, p, o) WHERE s IS NOT NULL AND o IS NOT NULL)"


_BUYERS = [f"SELECT 'c:BuyersOf_' || c_custkey, {SC}, 'c:BuyersIn_' || c_nationkey FROM customer", f"SELECT 'c:BuyersIn_' || n_nationkey, {SC}, 'c:BuyersInRegion_' || n_regionkey FROM nation"]
#: Schemas that the tables make: classes of buyers by customer, nation and region, with and without properties; the same with a way back from each region; one of which parts are about the vocabulary.
BUYERS = _present(
    [
        *_BUYERS,
        f"SELECT 'p:boughtBy_' || c_custkey, {SP}, 'p:boughtIn_' || c_nationkey FROM customer",
        f"SELECT 'p:boughtIn_' || n_nationkey, {SP}, 'p:boughtInRegion_' || n_regionkey FROM nation",
        f"SELECT 'p:boughtIn_' || n_nationkey, {DOM}, 'c:BuyersIn_' || n_nationkey FROM nation",
        f"SELECT 'p:boughtInRegion_' || n_regionkey, {RNG}, 'c:BuyersInRegion_' || n_regionkey FROM nation",
    ]
)
BUYERS_CYCLE = _present([*_BUYERS, f"SELECT 'c:BuyersInRegion_' || n_regionkey, {SC}, 'c:BuyersIn_' || n_nationkey FROM nation"])
HELD = """SELECT DISTINCT * FROM (
    SELECT 'rdf:_' || (c_custkey + 1) AS s, 'rdfs:range' AS p, 'c:BuyersOf_' || c_custkey AS o, 'constrains a vocabulary term' AS reason FROM customer WHERE c_mktsegment = 'MACHINERY'
    UNION ALL SELECT 'p:boughtBy_' || c_custkey, 'rdfs:subPropertyOf', 'rdfs:subClassOf', 'derives vocabulary triples' FROM customer WHERE c_mktsegment = 'BUILDING'
    UNION ALL SELECT 'c:BuyersOf_' || c_custkey, 'rdfs:subClassOf', 'rdfs:Datatype', 'derives a vocabulary class' FROM customer WHERE c_mktsegment = 'HOUSEHOLD') WHERE s IS NOT NULL AND o IS NOT NULL"""
