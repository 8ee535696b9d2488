"""SQL over the given tables for the graph queries: triples by names, hops, bystanders, weights, patterns."""

from __future__ import annotations

TRIPLES = """
triples AS MATERIALIZED (SELECT DISTINCT subj, prop, obj FROM (
  SELECT 'nation:' || n_nationkey AS subj, 'in_region' AS prop, 'region:' || n_regionkey AS obj FROM nation
  UNION ALL SELECT 'customer:' || c_custkey, 'customer_nation', 'nation:' || c_nationkey FROM customer
  UNION ALL SELECT 'customer:' || c_custkey, 'customer_segment', 'segment:' || c_mktsegment FROM customer
  UNION ALL SELECT 'supplier:' || s_suppkey, 'supplier_nation', 'nation:' || s_nationkey FROM supplier
  UNION ALL SELECT 'part:' || p_partkey, 'part_brand', 'brand:' || p_brand FROM part
  UNION ALL SELECT 'part:' || p_partkey, 'part_type', 'type:' || p_type FROM part
  UNION ALL SELECT 'part:' || p_partkey, 'part_name', 'pname:' || p_name FROM part
  UNION ALL SELECT 'part:' || p_partkey, 'part_size', 'size:' || p_size FROM part
  UNION ALL SELECT 'order:' || o_orderkey, 'placed_by', 'customer:' || o_custkey FROM orders
  UNION ALL SELECT 'order:' || o_orderkey, 'order_priority', 'priority:' || o_orderpriority FROM orders
  UNION ALL SELECT 'order:' || o_orderkey, 'order_status', 'status:' || o_orderstatus FROM orders
  UNION ALL SELECT 'order:' || o_orderkey, 'order_year', 'year:' || year(o_orderdate) FROM orders
  UNION ALL SELECT 'order:' || l_orderkey, 'order_part', 'part:' || l_partkey FROM lineitem
  UNION ALL SELECT 'order:' || l_orderkey, 'order_supplier', 'supplier:' || l_suppkey FROM lineitem
  UNION ALL SELECT 'order:' || l_orderkey, 'order_returned', 'part:' || l_partkey FROM lineitem WHERE l_returnflag = 'R'
  UNION ALL SELECT 'part:' || l_partkey, 'part_supplier', 'supplier:' || l_suppkey FROM lineitem
  UNION ALL SELECT 'customer:' || user_id, 'did_' || event_type, 'key:' || json_extract_string(props, '$.k') FROM events
    WHERE event_type IN ('view', 'click', 'purchase', 'signup', 'error')
  UNION ALL SELECT 'doc:' || doc_id, 'doc_lang', 'lang:' || lang FROM documents
  UNION ALL SELECT 'doc:' || doc_id, 'doc_source', 'source:' || source FROM documents
  UNION ALL SELECT 'doc:' || doc_id, 'doc_quality', 'quality:' || quality FROM labels
  UNION ALL SELECT 'doc:' || doc_id, 'doc_toxic', 'toxic:' || toxic FROM labels
  UNION ALL SELECT 'page:' || page_id, 'page_host', 'host:' || regexp_extract(url, '^https?://([^/?#]+)', 1) FROM pages
  UNION ALL SELECT 'page:' || page_id, 'page_lang', 'lang:' || regexp_extract(url, '^https?://[^/]+/([a-z][a-z])/', 1) FROM pages
  UNION ALL SELECT 'conv:' || conv_id, 'conv_role', 'role:' || role FROM conversations
  UNION ALL SELECT 'vec:' || vec_id, 'vec_label', 'label:' || label FROM embeddings
) WHERE subj IS NOT NULL AND obj IS NOT NULL)"""


def with_triples(select: str, *more: str) -> str:
    return "WITH " + ",\n".join([TRIPLES, *more]) + "\n" + select


def hops(names: list[str], d: int, capped: int | None = None, tag: str = "") -> list[str]:
    """CTEs adj, hops<tag>(q, node, h)."""
    out = ["adj AS (SELECT subj AS node, obj AS other FROM triples UNION ALL SELECT obj, subj FROM triples)"] if not tag or tag.endswith("first") else []
    if capped is not None:
        out.append("hub AS (SELECT node FROM adj GROUP BY node HAVING count(*) > %d)" % capped)
    out.append(f"r0{tag} AS (SELECT * FROM (VALUES {', '.join(f'({q}, {chr(39)}{n}{chr(39)}, 0)' for q, n in enumerate(names))}) v(q, node, h))")
    for k in range(1, d + 1):
        stop = " WHERE r.node NOT IN (SELECT node FROM hub)" if capped is not None else ""
        out.append(f"r{k}{tag} AS (SELECT DISTINCT r.q, a.other AS node, {k} AS h FROM r{k - 1}{tag} r JOIN adj a ON a.node = r.node{stop})")
    union = " UNION ALL ".join(f"SELECT * FROM r{k}{tag}" for k in range(d + 1))
    out.append(f"hops{tag} AS (SELECT q, node, min(h) AS h FROM ({union}) GROUP BY q, node)")
    out.append(f"near{tag} AS (SELECT node, min(h) AS h FROM hops{tag} GROUP BY node)")
    return out


def surroundings(d: int, tag: str = "", capped: bool = False) -> str:
    """CTE edges<tag>."""
    inner = f"(SELECT node FROM near{tag} WHERE h <= {d - 1}" + (" AND node NOT IN (SELECT node FROM hub)" if capped else "") + ")"
    return f"within{tag} AS {inner}, edges{tag} AS (SELECT t.* FROM triples t JOIN within{tag} i ON i.node = t.subj UNION SELECT t.* FROM triples t JOIN within{tag} i ON i.node = t.obj)"


def flagged(names: list[str], d: int, tag: str = "") -> list[str]:
    """CTEs that end in flagged<tag>(subj, prop, obj, depth, bystander)."""
    far, n = 1 << 20, len(names)
    column = lambda end, q: f"coalesce({end}{q}.h, {far})"
    joins = " ".join(f"LEFT JOIN hops{tag} {end}{q} ON {end}{q}.q = {q} AND {end}{q}.node = e.{'subj' if end == 's' else 'obj'}" for end in "so" for q in range(n))
    inward = lambda a, b: " OR ".join(f"({column(a, q)} <= {d - 1} AND {column(a, q)} <= {column(b, q)})" for q in range(n))
    least = ", ".join(column(end, q) for end in "so" for q in range(n))
    return [
        f"seen{tag} AS (SELECT e.*, {inward('o', 's')} AS in_subj, {inward('s', 'o')} AS in_obj, 1 + least({least}) AS depth FROM edges{tag} e {joins})",
        f"led_subj{tag} AS (SELECT DISTINCT subj, prop FROM seen{tag} WHERE in_subj)", f"led_obj{tag} AS (SELECT DISTINCT obj, prop FROM seen{tag} WHERE in_obj)",
        f"""flagged{tag} AS (SELECT e.*, (NOT in_subj AND a.subj IS NOT NULL) OR (NOT in_obj AND b.obj IS NOT NULL) AS bystander FROM seen{tag} e
          LEFT JOIN led_subj{tag} a ON a.subj = e.subj AND a.prop = e.prop LEFT JOIN led_obj{tag} b ON b.obj = e.obj AND b.prop = e.prop)""",
    ]


STATS = [
    "prop_n AS (SELECT prop, count(*) AS n FROM triples GROUP BY prop)", "total AS (SELECT count(*) AS n FROM triples)",
    "outs AS (SELECT prop, subj, count(*) AS n FROM triples GROUP BY prop, subj)", "ins AS (SELECT prop, obj, count(*) AS n FROM triples GROUP BY prop, obj)",
]


def weights(source: str, depth: str = "depth") -> str:
    """SELECT subj, prop, obj, participation, depth, weight from a CTE with subj, prop, obj and depth."""
    return f"""SELECT e.subj, e.prop, e.obj, outs.n + ins.n - 1 AS participation, e.depth, ln(total.n / prop_n.n) / ((outs.n + ins.n - 1) * ({depth}) * ({depth})) AS weight
      FROM {source} e JOIN prop_n ON prop_n.prop = e.prop JOIN outs ON outs.prop = e.prop AND outs.subj = e.subj JOIN ins ON ins.prop = e.prop AND ins.obj = e.obj, total"""


def weight_table(nodes: list[str], shape: list[tuple[int, str, int]]) -> list[str]:
    """CTEs that end in w(i, weight): Eq. 1 at depth 1 of the fixed intent's concrete edges."""
    values = ", ".join(f"({i}, '{nodes[s]}', '{p}', '{nodes[o]}', 1)" for i, (s, p, o) in enumerate(shape))
    return [*STATS, f"fixed AS (SELECT * FROM (VALUES {values}) v(i, subj, prop, obj, depth))", f"w AS (SELECT f.i, x.weight FROM fixed f JOIN ({weights('fixed')}) x ON x.subj = f.subj AND x.prop = f.prop AND x.obj = f.obj)"]


def connected(shape: list[tuple[int, str, int]], arity: int, mask: int) -> bool:
    edges = [(s, o) for i, (s, _, o) in enumerate(shape) if mask >> i & 1]
    reached = set(edges[0]) if edges else set()
    while any((s in reached) != (o in reached) for s, o in edges):
        reached |= {v for s, o in edges if s in reached or o in reached for v in (s, o)}
    return bool(edges) and all(s in reached for s, _ in edges) and set(range(arity)) <= reached


def pattern(shape: list[tuple[int, str, int]], kinds: list[str], arity: int, mask: int, injective: bool = True) -> str:
    """SELECT DISTINCT v0, v1, ... of the pattern, every edge a join over triples."""
    used = [i for i in range(len(shape)) if mask >> i & 1]
    where: dict[int, list[str]] = {}
    for i in used:
        for v, end in ((shape[i][0], "subj"), (shape[i][2], "obj")):
            where.setdefault(v, []).append(f"t{i}.{end}")
    tests = [f"{a} = {b}" for c in where.values() for a, b in zip(c, c[1:])]
    tests += [f"{where[a][0]} <> {where[b][0]}" for a in where for b in where if injective and a < b and kinds[a] == kinds[b]]
    source = ", ".join(f"(SELECT subj, obj FROM triples WHERE prop = '{shape[i][1]}') t{i}" for i in used)
    return f"SELECT DISTINCT {', '.join(f'{where[v][0]} AS v{v}' for v in range(arity))} FROM {source}" + (f" WHERE {' AND '.join(tests)}" if tests else "")


def answers(nodes: list[str], shape: list[tuple[int, str, int]], arity: int) -> list[str]:
    """CTEs that end in answers(v0, v1, ..., score): every pattern, the best score of each answer."""
    kinds = [n.partition(":")[0] for n in nodes]
    parts = []
    for mask in range(1, 1 << len(shape)):
        if connected(shape, arity, mask):
            score = " + ".join(f"(SELECT weight FROM w WHERE i = {i})" for i in range(len(shape)) if mask >> i & 1)
            parts.append(f"SELECT *, {score} AS score FROM ({pattern(shape, kinds, arity, mask)})")
    columns = ", ".join(f"v{i}" for i in range(arity))
    return [*weight_table(nodes, shape), f"answers AS (SELECT {columns}, max(score) AS score FROM ({' UNION ALL '.join(parts)}) GROUP BY {columns})"]


def ranking(nodes: list[str], shape: list[tuple[int, str, int]], arity: int, k: int) -> list[str]:
    """CTEs that end in ranking(rank, v0, ..., score): the best k answers besides the example."""
    example = " AND ".join(f"v{i} = '{nodes[i]}'" for i in range(arity))
    order = ", ".join(["score DESC", *(f"v{i}" for i in range(arity))])
    return [*answers(nodes, shape, arity), f"ranking AS (SELECT row_number() OVER (ORDER BY {order}) AS rank, * FROM answers WHERE NOT ({example}) QUALIFY rank <= {k})"]
