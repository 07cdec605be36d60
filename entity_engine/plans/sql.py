"""DuckDB SQL that the queries of blocks are compared with."""

from __future__ import annotations

from entity_engine.functions.lsh import MODULUS, HashFamily
from entity_engine.operators.blocking import PART_TEXT

#: (id, text expression) of the tables that are blocked.
TEXTS = {"documents": ("doc_id", "text"), "part": ("p_partkey", PART_TEXT), "conversations": ("conv_id * 1000 + turn", "text")}


def front(table: str = "documents", family: HashFamily | None = None) -> str:
    """CTEs: rec (rid, ws), edges (bucket_id, band, rid), sizes (bucket_id, x), ns (edges of buckets with x > 1)."""
    family = family or HashFamily()
    rid, text = TEXTS[table]
    draws = ", ".join(f"({k}, {s}, {z})" for k, (s, z) in enumerate(family.coefficients))
    return f"""
fam(k, s, z) AS (VALUES {draws}),
rec AS MATERIALIZED (SELECT {rid} AS rid, list_distinct(regexp_extract_all(lower(coalesce({text}, '')), '[a-z0-9]+')) AS ws FROM {table}),
wid AS (SELECT rid, CAST('0x' || substr(md5(word), 1, 8) AS BIGINT) AS w FROM (SELECT rid, unnest(ws) AS word FROM rec)),
mh AS (SELECT rid, k, min((w * s + z) % {MODULUS}) AS h FROM wid, fam GROUP BY rid, k),
edges AS MATERIALIZED (SELECT CAST(k // {family.a} AS VARCHAR) || ':' || string_agg(CAST(h AS VARCHAR), ':' ORDER BY k) AS bucket_id, CAST(k // {family.a} AS INTEGER) AS band, rid FROM mh GROUP BY rid, k // {family.a}),
sizes AS MATERIALIZED (SELECT bucket_id, count(*) AS x FROM edges GROUP BY bucket_id),
ns AS MATERIALIZED (SELECT e.bucket_id, e.band, e.rid, s.x FROM edges e JOIN sizes s ON s.bucket_id = e.bucket_id WHERE s.x > 1)"""


PAIRS = "pairs AS MATERIALIZED (SELECT DISTINCT a.rid AS lo, b.rid AS hi FROM ns a JOIN ns b ON a.bucket_id = b.bucket_id AND a.rid < b.rid)"


def matches(theta: float = 0.8) -> str:
    return f"""{PAIRS},
matches AS MATERIALIZED (SELECT lo, hi FROM (SELECT lo, hi, len(list_intersect(a.ws, b.ws)) AS i, len(a.ws) AS na, len(b.ws) AS nb FROM pairs JOIN rec a ON a.rid = lo JOIN rec b ON b.rid = hi)
  WHERE na + nb - i > 0 AND i / (na + nb - i) >= {theta})"""


def components(theta: float = 0.8) -> str:
    return f"""{matches(theta)},
links AS (SELECT lo AS a, hi AS b FROM matches UNION ALL SELECT hi, lo FROM matches),
reach AS (SELECT rid AS v, rid AS c FROM rec UNION SELECT links.b, reach.c FROM reach JOIN links ON links.a = reach.v),
comp AS (SELECT v AS rid, min(c) AS entity_id FROM reach GROUP BY v)"""


def block(select: str, table: str = "documents", family: HashFamily | None = None, ctes: str = "", recursive: bool = False) -> str:
    return f"WITH {'RECURSIVE ' if recursive else ''}{front(table, family)}{', ' + ctes if ctes else ''} {select}"


def loads(p: int, kind: str) -> str:
    """SELECT (processor, load) for a kind of load, over the CTEs of :func:`front`."""
    h = "CAST('0x' || substr(md5({}), 1, 8) AS BIGINT)"
    if kind.startswith("bucket"):
        load = "x * (x - 1) // 2" if kind == "bucket_compute" else "x"
        rows = f"SELECT {h.format('bucket_id')} % {p} AS processor, {load} AS l FROM sizes WHERE x > 1"
    else:
        load = "x - i" if kind == "record_comm_send" else "i - 1"
        rows = f"SELECT {h.format('CAST(rid AS VARCHAR)')} % {p} AS processor, {load} AS l FROM (SELECT rid, x, row_number() OVER (PARTITION BY bucket_id ORDER BY rid) AS i FROM ns)"
    return f"SELECT r.processor, CAST(coalesce(sum(l), 0) AS BIGINT) AS load FROM (SELECT range AS processor FROM range({p})) r LEFT JOIN ({rows}) q ON q.processor = r.processor GROUP BY r.processor"
