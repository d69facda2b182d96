"""The graphs and the census in DuckDB's SQL, for comparison with the engine."""

from __future__ import annotations

from ..functions.draws import draw_sql
from ..graphs.model import SPAN, TYPE_CODES


def nid(letter: str, key: str) -> str:
    return f"(CAST({key} AS BIGINT) + {TYPE_CODES[letter] * SPAN})"


def label(x: str) -> str:
    return f"(CASE {x} // {SPAN} " + " ".join(f"WHEN {v} THEN '{k}'" for k, v in TYPE_CODES.items()) + " END)"


def _lines(segment: str | None, year: int | None) -> str:
    where = [f"year(o_orderdate) = {year}"] if year is not None else []
    where += [f"o_custkey IN (SELECT c_custkey FROM customer WHERE c_mktsegment = '{segment}')"] if segment else []
    return "SELECT l_orderkey, l_partkey, l_suppkey FROM lineitem WHERE l_orderkey IN (SELECT o_orderkey FROM orders" + (" WHERE " + " AND ".join(where) if where else "") + ")"


O, P, S = nid("O", "l_orderkey"), nid("P", "l_partkey"), nid("S", "l_suppkey")
KIND = draw_sql("p_brand || '~' || CAST(p_size AS VARCHAR)")
PAIRS = {
    "supply_slice": f"WITH x AS ({_lines('BUILDING', 1999)}) SELECT {S} AS u, {P} AS v FROM x UNION ALL SELECT {P}, {O} FROM x",
    "supply": f"WITH x AS ({_lines(None, None)}), n AS (SELECT o_orderkey AS a, lead(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS b FROM orders) SELECT {S} AS u, {P} AS v FROM x UNION ALL SELECT {P}, {O} FROM x UNION ALL SELECT {nid('O', 'a')}, {nid('O', 'b')} FROM n WHERE b IS NOT NULL",
    "cooccur": f"WITH o AS (SELECT * FROM orders WHERE o_orderdate >= TIMESTAMP '1998-01-01' AND o_orderdate < TIMESTAMP '1998-04-01'), x AS (SELECT * FROM lineitem WHERE l_orderkey IN (SELECT o_orderkey FROM o)), w AS (SELECT l_orderkey, {P} AS n FROM x UNION SELECT l_orderkey, {S} FROM x UNION SELECT o_orderkey, {nid('C', 'o_custkey')} FROM o UNION SELECT o_orderkey, {nid('D', chr(115) + 'trftime(o_orderdate, ' + chr(39) + '%Y%m%d' + chr(39) + ')')} FROM o) SELECT a.n AS u, b.n AS v FROM w a JOIN w b ON a.l_orderkey = b.l_orderkey AND a.n < b.n",
    "star": f"SELECT {O} AS u, {P} AS v FROM lineitem UNION ALL SELECT {O}, {S} FROM lineitem UNION ALL SELECT {nid('O', 'o_orderkey')}, {nid('C', 'o_custkey')} FROM orders UNION ALL SELECT {nid('O', 'o_orderkey')}, {nid('D', chr(115) + 'trftime(o_orderdate, ' + chr(39) + '%Y%m%d' + chr(39) + ')')} FROM orders UNION ALL SELECT {O}, {nid('K', KIND)} FROM lineitem JOIN part ON l_partkey = p_partkey",
    "event_star": f"SELECT {nid('E', 'event_id')} AS u, unnest([{nid('U', 'user_id')}, {nid('T', draw_sql('event_type'))}, {nid('K', 'regexp_extract(props, ' + chr(39) + ': *([0-9]+)' + chr(39) + ', 1)')}, {nid('H', 'strftime(ts, ' + chr(39) + '%Y%m%d%H' + chr(39) + ')')}]) AS v FROM events",
    "geo": f"SELECT {nid('R', 'n_regionkey')} AS u, {nid('N', 'n_nationkey')} AS v FROM nation UNION ALL SELECT {nid('N', 's_nationkey')}, {nid('S', 's_suppkey')} FROM supplier",
    "lexicon": f"WITH w AS (SELECT doc_id, unnest(list_distinct(string_split_regex(lower(text), '[^\\p{{L}}\\p{{N}}]+'))) AS word FROM documents), f AS (SELECT word FROM w WHERE word <> '' GROUP BY word HAVING count(*) BETWEEN 2 AND 50) SELECT {nid('X', 'doc_id')} AS u, {nid('W', draw_sql('word'))} AS v FROM w WHERE word IN (SELECT word FROM f) UNION ALL SELECT {nid('X', 'doc_id')}, {nid('K', draw_sql('source'))} FROM documents UNION ALL SELECT {nid('X', 'doc_id')}, {nid('T', draw_sql('lang'))} FROM documents",
    "weblinks": f"SELECT {nid('G', 'page_id')} AS u, {nid('H', draw_sql(chr(114) + 'egexp_extract(url, ' + chr(39) + '^[a-z]+://([^/?#]+)' + chr(39) + ', 1)'))} AS v FROM pages WHERE regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) <> '' UNION ALL SELECT {nid('G', 'page_id')}, {nid('K', draw_sql('href'))} FROM (SELECT page_id, unnest(list_distinct(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1))) AS href FROM pages)",
}
ORDERS = {"supply_slice": "OPS", "supply": "OPS", "cooccur": "CDPS", "star": "CDKOPS", "event_star": "EHKTU", "geo": "NRS", "lexicon": "KTWX", "weblinks": "GHK"}


def graph(name: str, hide: str | None = None) -> str:
    """CTEs raw, edges, nodes, arcs, degree, about (nid, label, lab, degree); hide is a condition under which a label is hidden."""
    order = list(ORDERS[name]) + (["unlabeled"] if hide else [])
    shown = f"CASE WHEN {hide} THEN 'unlabeled' ELSE {label('nid')} END" if hide else label("nid")
    places = "[" + ", ".join(f"'{x}'" for x in order) + "]"
    return f"""raw AS ({PAIRS[name]}),
edges AS (SELECT least(u, v) AS u, greatest(u, v) AS v, CAST(count(*) AS BIGINT) AS weight FROM raw WHERE u <> v GROUP BY 1, 2),
nodes AS (SELECT nid, {shown} AS label FROM (SELECT u AS nid FROM raw UNION SELECT v FROM raw)),
arcs AS (SELECT u AS src, v AS dst FROM edges UNION ALL SELECT v, u FROM edges),
degree AS (SELECT src AS nid, CAST(count(*) AS BIGINT) AS degree FROM arcs GROUP BY 1),
about AS (SELECT n.nid, label, CAST(list_position({places}, label) AS INTEGER) AS lab, coalesce(degree, 0) AS degree FROM nodes n LEFT JOIN degree d ON n.nid = d.nid),
label_degrees AS (SELECT src AS nid, lab AS dst_lab, CAST(count(*) AS BIGINT) AS cnt FROM arcs JOIN about ON dst = about.nid GROUP BY 1, 2)"""


def census(name: str, roots: str, e_max: int, d_max: str | None = None, mask: bool = False, hide: str | None = None, select: str = "SELECT root, code, n_edges, cnt FROM census", min_edges: int = 1, branches: str | None = None, directed: bool = False) -> str:
    """The census by growing and merging whole edge sets in a recursive statement; roots is a SELECT of nid.

    branches is a condition on root and branch, the place of a set's least root edge among the root's neighbours by id;
    directed splits counts by the direction that the raw pairs have.
    """
    k = len(ORDERS[name]) + bool(hide) + mask
    width = 2 * k if directed else k
    kept = f"WHERE sid IN (SELECT sid FROM (SELECT sid, e.root, min(branch) AS branch FROM ends e JOIN spokes s ON e.root = s.root AND ((e.u = s.root AND e.v = s.far) OR (e.v = s.root AND e.u = s.far)) GROUP BY sid, e.root) WHERE {branches})" if branches else ""
    turn = f" + CASE WHEN EXISTS (SELECT 1 FROM (SELECT DISTINCT u, v FROM raw) w WHERE w.u = own AND w.v = other) THEN 0 ELSE {k} END" if directed else ""
    is_open = f"(stem = root OR stem IN (SELECT nid FROM about WHERE degree <= {d_max}))" if d_max is not None else "TRUE"
    counts = ", ".join(f"count(*) FILTER (WHERE far = {i}) AS t{i}" for i in range(1, width + 1))
    order = ", ".join(["lab DESC", *(f"t{i} DESC" for i in range(1, width + 1))])
    text = "lab || ':' || " + " || ',' || ".join(f"t{i}" for i in range(1, width + 1))
    masked = f"CASE WHEN {{0}} = root THEN {k} ELSE {{1}} END" if mask else "{1}"
    return f"""WITH RECURSIVE {graph(name, hide)},
numbered AS (SELECT u, v, row_number() OVER (ORDER BY u, v) AS eid FROM edges),
moves AS (SELECT u AS src, v AS dst, eid FROM numbered UNION ALL SELECT v, u, eid FROM numbered),
grown AS (
  SELECT nid AS root, [nid] AS members, CAST([] AS BIGINT[]) AS picked FROM ({roots})
  UNION
  SELECT root, list_sort(list_distinct(list_append(members, dst))), list_sort(list_append(picked, eid))
  FROM (SELECT root, members, picked, unnest(members) AS stem FROM grown WHERE len(picked) < {e_max}) JOIN moves ON src = stem
  WHERE NOT list_contains(picked, eid) AND {is_open}
),
sets AS (SELECT row_number() OVER () AS sid, root, picked FROM grown WHERE len(picked) >= {min_edges}),
spokes AS (SELECT src AS root, dst AS far, row_number() OVER (PARTITION BY src ORDER BY dst) - 1 AS branch FROM arcs),
ends AS (SELECT sid, root, len(picked) AS n_edges, e.u, e.v FROM (SELECT sid, root, picked, unnest(picked) AS eid FROM sets) s JOIN numbered e USING (eid)),
touches AS (
  SELECT sid, root, n_edges, u AS own, v AS other FROM ends {kept} UNION ALL SELECT sid, root, n_edges, v, u FROM ends {kept}
),
places AS (
  SELECT sid, root, n_edges, own, {masked.format('own', 'a.lab')} AS lab, {masked.format('other', 'b.lab')}{turn} AS far
  FROM touches JOIN about a ON own = a.nid JOIN about b ON other = b.nid
),
sequences AS (SELECT sid, root, n_edges, own, lab, {counts} FROM places GROUP BY sid, root, n_edges, own, lab),
codes AS (SELECT sid, root, CAST(n_edges AS INTEGER) AS n_edges, string_agg({text}, '|' ORDER BY {order}) AS code FROM sequences GROUP BY sid, root, n_edges),
census AS (SELECT root, code, n_edges, CAST(count(*) AS BIGINT) AS cnt FROM codes GROUP BY root, code, n_edges)
{select}"""
