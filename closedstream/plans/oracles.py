"""DuckDB texts for the registered queries."""

from __future__ import annotations

STEP = "CASE WHEN event_type IN ('view', 'click') THEN 1 WHEN event_type = 'purchase' THEN 0 ELSE -1 END"
SESSIONS = f"""e AS (SELECT user_id, CAST(CAST(ts AS DATE) AS VARCHAR) AS day, {STEP} AS step, row_number() OVER (PARTITION BY user_id, CAST(ts AS DATE) ORDER BY ts, event_id) AS i FROM events),
s AS (SELECT *, sum(step) OVER (PARTITION BY user_id, day ORDER BY i) AS total FROM e),
d AS (SELECT *, CAST(total + greatest(0, max(1 - total) OVER (PARTITION BY user_id, day ORDER BY i)) AS INTEGER) AS depth FROM s),
codes AS (SELECT user_id, day, list_prepend(0, list(depth ORDER BY i)) AS code FROM d GROUP BY ALL)"""
ORDERS = """e AS (SELECT l_orderkey AS tid, CASE l_returnflag WHEN 'R' THEN 1 WHEN 'A' THEN 0 ELSE -1 END AS step,
  row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_shipdate, l_quantity, l_extendedprice, l_returnflag) AS i FROM lineitem),
s AS (SELECT *, sum(step) OVER (PARTITION BY tid ORDER BY i) AS total FROM e),
d AS (SELECT *, CAST(total + greatest(0, max(1 - total) OVER (PARTITION BY tid ORDER BY i)) AS INTEGER) AS depth FROM s),
codes AS (SELECT tid, list_prepend(0, list(depth ORDER BY i)) AS code FROM d GROUP BY tid)"""
SHAPES = "shapes AS (SELECT row_number() OVER () AS sid, code AS shape, w FROM (SELECT code, count(*) AS w FROM codes GROUP BY code))"


def text(c: str) -> str:
    return f"array_to_string({c}, ',')"


def nodes_cte() -> str:
    return """n AS (SELECT sid, pos, shape[pos] AS depth FROM shapes, unnest(range(1, len(shape) + 1)) AS t(pos)),
p AS (SELECT a.sid, a.pos, max(b.pos) AS par FROM n a LEFT JOIN n b ON a.sid = b.sid AND b.pos < a.pos AND b.depth = a.depth - 1 GROUP BY a.sid, a.pos)"""


def frequent(source: str, k: int, least: int, unordered: bool = False) -> str:
    """CTEs up to f(code, support): all ordered patterns of at most k nodes; of at most 4, one is not canonical."""
    name = "CASE WHEN c = [0, 1, 1, 2] THEN [0, 1, 2, 1] ELSE c END" if unordered else "c"
    return f"""{source}, {SHAPES}, {nodes_cte()},
occ AS (SELECT sid, [pos] AS m, [CAST(0 AS INTEGER)] AS c FROM p
  UNION ALL SELECT o.sid, list_append(o.m, p.pos), list_append(o.c, CAST(o.c[list_position(o.m, p.par)] + 1 AS INTEGER)) FROM occ o JOIN p ON p.sid = o.sid AND p.pos > o.m[len(o.m)] AND list_contains(o.m, p.par) WHERE len(o.c) < {k}),
f AS (SELECT c2 AS code, CAST(sum(w) AS BIGINT) AS support FROM (SELECT DISTINCT sid, {name} AS c2 FROM occ) q JOIN shapes USING (sid) GROUP BY c2 HAVING sum(w) >= {least})"""


REDUCED = """red AS (SELECT code, support, list_concat(code[1:i - 1], code[i + 1:len(code)]) AS r FROM f, unnest(range(2, len(code) + 1)) AS t(i) WHERE i = len(code) OR code[i + 1] <= code[i]
  UNION ALL SELECT code, support, list_transform(code[2:len(code)], lambda x: CAST(x - 1 AS INTEGER)) FROM f WHERE len(code) > 1 AND len(list_filter(code, lambda x: x = 1)) = 1),
above AS (SELECT r, max(support) AS top FROM red GROUP BY r)"""


def recursive(ctes: str, select: str) -> str:
    return f"WITH RECURSIVE {ctes} {select}"


def frequent_sql(source: str, k: int, least: int, unordered: bool = False) -> str:
    return recursive(frequent(source, k, least, unordered), f"SELECT {text('code')} AS code, CAST(len(code) AS INTEGER) AS size, support FROM f")


def closed_sql(source: str, k: int, least: int, ident: str | None = None, extra: str = "") -> str:
    """``ident``: an interval id of {s}; ties are then between ids."""
    same = (lambda s: ident.format(s=s)) if ident else (lambda s: s)
    more = f", CAST({same('support')} AS BIGINT) AS interval_id" if ident else ""
    return recursive(f"{frequent(source, k, least)}, {REDUCED}{extra}", f"SELECT {text('f.code')} AS code, CAST(len(f.code) AS INTEGER) AS size, support{more} FROM f LEFT JOIN above ON f.code = above.r WHERE top IS NULL OR {same('top')} <> {same('support')}")


ITEMSETS = "codes AS (SELECT l_orderkey AS tid, list_sort(list_distinct(list(CAST(l_suppkey % 8 AS INTEGER)))) AS code FROM lineitem GROUP BY l_orderkey)"
SPARSE = ITEMSETS.replace("% 8", "% 200")


def itemset_supports(where: str = "TRUE", least: int = 1, largest: int = 99, source: str = SPARSE) -> str:
    """CTEs up to f(items, support): every order lists its subsets once."""
    return f"""{source},
f AS (SELECT items, count(*) AS support FROM (SELECT list_filter(code, lambda x, i: (b >> (i - 1)) & 1 = 1) AS items FROM codes, unnest(range(1, 1 << len(code))) AS t(b) WHERE {where}) q
  WHERE len(items) <= {largest} GROUP BY items HAVING count(*) >= {least}),
red AS (SELECT list_concat(items[1:i - 1], items[i + 1:len(items)]) AS r, support FROM f, unnest(range(1, len(items) + 1)) AS t(i)),
above AS (SELECT r, max(support) AS top FROM red GROUP BY r),
closed AS (SELECT items, support FROM f LEFT JOIN above ON items = r WHERE top IS NULL OR top < support)"""


CLOSED_SETS = "SELECT array_to_string(items, ',') AS code, CAST(len(items) AS INTEGER) AS size, support FROM closed"

_REST = SESSIONS[SESSIONS.index(chr(10)) :]
VISITS = "e AS (SELECT user_id, day, " + STEP + " AS step, row_number() OVER (PARTITION BY user_id, day ORDER BY ts, event_id) AS i FROM (SELECT *, CAST(DATE '2024-01-01' + CAST((CAST(ts AS DATE) - DATE '2024-01-01') // 5 * 5 AS INTEGER) AS VARCHAR) AS day FROM events)), " + _REST
HIERARCHY = """ln AS (SELECT l_orderkey AS o_orderkey, count(*) AS n FROM lineitem GROUP BY 1),
codes AS (SELECT o_custkey AS tid, list_prepend(0, flatten(list(list_prepend(1, list_transform(range(0, coalesce(n, 0)), lambda i: 2)) ORDER BY o_orderdate, o_orderkey))) AS code
  FROM orders LEFT JOIN ln USING (o_orderkey) GROUP BY o_custkey)"""
HOURS = """k AS (SELECT user_id, CAST(CAST(ts AS DATE) AS VARCHAR) AS day, hour(ts) AS h, CAST(list_position(['view', 'click', 'purchase', 'signup', 'error'], event_type) AS INTEGER) AS k FROM events),
u AS (SELECT DISTINCT user_id, day, h, k FROM k)"""


def sequences(k: int, least: int) -> str:
    """CTEs up to closed(code, support): sub-sequences of at most k items, picked item by item in order; -1 parts elements."""
    return f"""{HOURS}, it AS (SELECT user_id, day, h, k, row_number() OVER (PARTITION BY user_id, day ORDER BY h, k) AS pos FROM u),
occ AS (SELECT user_id, day, pos, h, [k] AS c, 1 AS n FROM it
  UNION ALL SELECT o.user_id, o.day, it.pos, it.h, CASE WHEN it.h = o.h THEN list_append(o.c, it.k) ELSE list_concat(o.c, [CAST(-1 AS INTEGER), it.k]) END, o.n + 1
  FROM occ o JOIN it ON it.user_id = o.user_id AND it.day = o.day AND it.pos > o.pos WHERE o.n < {k}),
f AS (SELECT c, any_value(n) AS n, count(DISTINCT (user_id, day)) AS support FROM occ GROUP BY c HAVING count(DISTINCT (user_id, day)) >= {least}),
red AS (SELECT support, CASE WHEN (i = 1 OR c[i - 1] = -1) AND (i = len(c) OR c[i + 1] = -1)
    THEN CASE WHEN i < len(c) THEN list_concat(c[1:i - 1], c[i + 2:len(c)]) ELSE c[1:i - 2] END
    ELSE list_concat(c[1:i - 1], c[i + 1:len(c)]) END AS r FROM f, unnest(range(1, len(c) + 1)) AS t(i) WHERE c[i] <> -1 AND len(c) > 1),
above AS (SELECT r, max(support) AS top FROM red GROUP BY r),
closed AS (SELECT c AS code, n, support FROM f LEFT JOIN above ON c = r WHERE top IS NULL OR top < support)"""


def canonical(source: str, depth: int = 24) -> str:
    """CTEs up to canon(sid, code): level by level from the deepest, each node's subtrees in descending order."""
    levels = [f"l{depth} AS (SELECT sid, pos, par, [CAST(0 AS INTEGER)] AS code FROM q WHERE depth = {depth})"]
    for d in range(depth - 1, -1, -1):
        kids = "list_transform(flatten(list(c.code ORDER BY c.code DESC) FILTER (c.code IS NOT NULL)), lambda x: CAST(x + 1 AS INTEGER))"
        levels.append(f"l{d} AS (SELECT q.sid, q.pos, q.par, list_prepend(CAST(0 AS INTEGER), coalesce({kids}, [])) AS code FROM q LEFT JOIN l{d + 1} c ON c.sid = q.sid AND c.par = q.pos WHERE q.depth = {d} GROUP BY q.sid, q.pos, q.par)")
    return f"{source}, {SHAPES}, {nodes_cte()}, q AS (SELECT p.sid, p.pos, p.par, n.depth FROM p JOIN n ON p.sid = n.sid AND p.pos = n.pos), {', '.join(levels)}, canon AS (SELECT sid, code FROM l0)"
