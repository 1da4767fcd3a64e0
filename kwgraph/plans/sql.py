"""SQL counterparts: the graph of the raw tables and its paths, rebuilt in DuckDB without anything of the engine."""

from __future__ import annotations

from kwgraph.ids import ORDINAL, SHIFT

UNIT = 1_000_000


def nid(type_: str, key: str) -> str:
    return f"({ORDINAL[type_] << SHIFT} + CAST({key} AS BIGINT))"


LINES = f"""
lines AS (SELECT *, {ORDINAL['lineitem'] << SHIFT} + l_orderkey * 256 + row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey,
  l_shipdate, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus) AS line_id FROM lineitem)"""

SOLID = f"""
solid AS (
  SELECT {nid('region', 'n_regionkey')} AS src, {nid('nation', 'n_nationkey')} AS dst, 'nest' AS link FROM nation
  UNION ALL SELECT {nid('customer', 'c_custkey')}, {nid('nation', 'c_nationkey')}, 'ref' FROM customer
  UNION ALL SELECT {nid('supplier', 's_suppkey')}, {nid('nation', 's_nationkey')}, 'ref' FROM supplier
  UNION ALL SELECT {nid('orders', 'o_orderkey')}, {nid('customer', 'o_custkey')}, 'ref' FROM orders
  UNION ALL SELECT {nid('orders', 'l_orderkey')}, line_id, 'in' FROM lines
  UNION ALL SELECT line_id, {nid('part', 'l_partkey')}, 'out' FROM lines
  UNION ALL SELECT line_id, {nid('supplier', 'l_suppkey')}, 'out' FROM lines)"""


def edges(policy: str = "judicious") -> str:
    links = {"none": "", "judicious": "'ref', 'in', 'out'", "all": "'ref', 'in', 'out', 'nest'"}[policy]
    back = f" UNION ALL SELECT dst, src, false, 'back' FROM solid WHERE link IN ({links})" if links else ""
    return f"{LINES},{SOLID},\nedges AS (SELECT src, dst, true AS solid, link FROM solid{back})"


#: Lane edges: a connector has a solid lane 0 and a back lane 1.
LANES = f"""
lane AS (SELECT src, CASE WHEN (src >> {SHIFT}) = {ORDINAL['lineitem']} AND NOT solid THEN 1 ELSE 0 END AS sl,
  dst, CASE WHEN (dst >> {SHIFT}) = {ORDINAL['lineitem']} AND NOT solid THEN 1 ELSE 0 END AS dl FROM edges)"""


def seeds(hits: list[str]) -> str:
    """``hits``: per word a query giving node ids; words on connectors sit in both lanes."""
    parts = " UNION ALL ".join(f"SELECT {k} AS k, node FROM ({q})" for k, q in enumerate(hits))
    return f"""
kw AS ({parts}),
seed AS (SELECT k, node, 0 AS lane FROM kw UNION ALL SELECT k, node, 1 FROM kw WHERE (node >> {SHIFT}) = {ORDINAL['lineitem']})"""


def paths(bound: int) -> str:
    """All simple paths to a word of up to ``bound`` edges."""
    return f"""
path AS (
  SELECT k, node AS head, lane, [node, CAST(-1 - k AS BIGINT)] AS p, 0 AS len FROM seed
  UNION ALL
  SELECT path.k, lane.src, lane.sl, list_prepend(lane.src, path.p), len + 1
  FROM path JOIN lane ON path.head = lane.dst AND path.lane = lane.dl
  WHERE len < {bound} AND NOT list_contains(path.p, lane.src))"""


def answers(k: int, two_children: bool = True) -> str:
    """raw(root, lane, height, es) of all answers; es are '<src>><dst>' strings, word edges included."""
    steps = "list_transform(range(1, len({0}.p)), lambda i: {0}.p[i] || '>' || {0}.p[i + 1])"
    froms = "path p0 " + " ".join(f"JOIN path p{i} ON p{i}.k = {i} AND p{i}.head = p0.head AND p{i}.lane = p0.lane" for i in range(1, k))
    es = f"list_distinct(list_concat({', '.join(steps.format(f'p{i}') for i in range(k))}))" if k > 1 else steps.format("p0")
    ns = f"len(list_distinct(list_concat({', '.join(f'p{i}.p' for i in range(k))})))"
    firsts = f"len(list_distinct([{', '.join(f'p{i}.p[2]' for i in range(k))}]))"
    high = f"greatest({', '.join(f'p{i}.len' for i in range(k))})" if k > 1 else "p0.len"
    test = " AND firsts >= 2" if two_children else ""
    return f"""
raw AS (SELECT root, lane, height, es FROM (
  SELECT p0.head AS root, p0.lane AS lane, {high} AS height, {es} AS es, {ns} AS ns, {firsts} AS firsts FROM {froms} WHERE p0.k = 0)
  WHERE len(es) = ns - 1{test})"""


#: Rows of answers: root, height (micro-units), weight by edge count, undirected canon without word edges.
CANON = """
ans AS (SELECT root, lane, height, es, list_filter(es, lambda e: NOT contains(e, '>-')) AS plain FROM raw),
rows AS (SELECT root, lane, height, es, plain, CASE WHEN len(plain) = 0 THEN CAST(root AS VARCHAR) ELSE array_to_string(list_sort(list_distinct(list_transform(plain,
  lambda e: least(CAST(split_part(e, '>', 1) AS BIGINT), CAST(split_part(e, '>', 2) AS BIGINT)) || '-' || greatest(CAST(split_part(e, '>', 1) AS BIGINT), CAST(split_part(e, '>', 2) AS BIGINT))))), '|') END AS canon FROM ans)"""


def search(hits: list[str], bound: int, policy: str = "judicious") -> str:
    """WITH clause up to rows(root, lane, height, es, plain, canon)."""
    return f"WITH RECURSIVE {edges(policy)},{LANES},{seeds(hits)},{paths(bound)},{answers(len(hits))},{CANON}"


#: Fixed value: the token pattern.
TOKEN = r"[\p{L}\p{N}][\p{L}\p{N}#_-]*"


def tokens(col: str) -> str:
    return f"regexp_extract_all(lower(coalesce({col}, '')), '{TOKEN}')"


_MONEY = "CAST(CAST({0} AS DECIMAL(18,2)) AS VARCHAR)"
_DAY = "strftime({0}, '%Y-%m-%d')"


def _node(type_: str, key: str, title: str, values: dict[str, str], source: str, parent: str = "NULL") -> str:
    cells = ", ".join(f"{{'path': '{p}', 'value': {v}}}" for p, v in values.items())
    return f"SELECT {key} AS node_id, '{type_}' AS type, {title} AS title, [{cells}] AS props, CAST({parent} AS BIGINT) AS parent_id FROM {source}"


NODES = "nodes AS (" + " UNION ALL ".join([
    _node("region", nid("region", "r_regionkey"), "r_name", {"r_name": "r_name"}, "region"),
    _node("nation", nid("nation", "n_nationkey"), "n_name", {"n_name": "n_name"}, "nation", nid("region", "n_regionkey")),
    _node("customer", nid("customer", "c_custkey"), "c_name", {"c_name": "c_name", "c_acctbal": _MONEY.format("c_acctbal"), "c_mktsegment": "c_mktsegment"}, "customer"),
    _node("supplier", nid("supplier", "s_suppkey"), "s_name", {"s_name": "s_name", "s_acctbal": _MONEY.format("s_acctbal")}, "supplier"),
    _node("part", nid("part", "p_partkey"), "p_name", {"p_name": "p_name", "p_brand": "p_brand", "p_type": "p_type", "p_size": "CAST(p_size AS VARCHAR)", "p_retailprice": _MONEY.format("p_retailprice")}, "part"),
    _node("orders", nid("orders", "o_orderkey"), "NULL", {"o_orderstatus": "o_orderstatus", "o_totalprice": _MONEY.format("o_totalprice"), "o_orderdate": _DAY.format("o_orderdate"), "o_orderpriority": "o_orderpriority"}, "orders"),
    _node("lineitem", "line_id", "NULL", {"l_quantity": _MONEY.format("l_quantity"), "l_returnflag": "l_returnflag", "l_linestatus": "l_linestatus", "l_shipdate": _DAY.format("l_shipdate")}, "lines", nid("orders", "l_orderkey")),
]) + ")"

#: fields(node_id, field, text) of the commerce nodes.
FIELDS = """
fields AS (
  SELECT node_id, 'title' AS field, coalesce(title, '') AS text FROM nodes
  UNION ALL SELECT node_id, 'content', array_to_string(list_transform(props, lambda p: p.value), ' ') FROM nodes
  UNION ALL SELECT node_id, 'structure', concat_ws(' ', type, array_to_string(list_transform(props, lambda p: p.path), ' ')) FROM nodes)"""

POSTINGS = f"""
posts AS (SELECT term, node_id, field, count(*) AS tf, any_value(n) AS field_len FROM
  (SELECT node_id, field, len(t) AS n, unnest(t) AS term FROM (SELECT node_id, field, {tokens('text')} AS t FROM fields)) GROUP BY term, node_id, field)"""
TEXT = f"{LINES}, {NODES},{FIELDS},{POSTINGS}"
