"""DuckDB SQL for the same results, in forms unrelated to the code under test.

dual: covers of items as bit masks, closed under pairwise intersection in a recursive query. For at most 64 rows.
primal: rows as item lists, closed under intersection with rows.
"""

from __future__ import annotations

from rowmeet.plans.workloads import EIGHT_ROWS, THREE_ROWS

TX = {
    "expr": "SELECT DISTINCT pos::BIGINT AS tid, vec_id || sign AS item FROM cells",
    "genes": "SELECT DISTINCT vec_id AS tid, pos || sign AS item FROM cells",
    "nation": """SELECT DISTINCT nation::BIGINT AS tid, part || sign AS item FROM levels""",
    "first64": """SELECT DISTINCT doc_id AS tid, item FROM (SELECT doc_id, unnest(regexp_split_to_array(lower(text), '[^a-z]+')) AS item
      FROM (SELECT doc_id, text FROM documents WHERE doc_id IS NOT NULL ORDER BY doc_id LIMIT 64)) WHERE item <> ''""",
    "docs": """SELECT DISTINCT doc_id AS tid, item FROM (SELECT doc_id, unnest(regexp_split_to_array(lower(text), '[^a-z]+')) AS item
      FROM documents WHERE doc_id IS NOT NULL) WHERE item <> ''""",
    "sessions": """SELECT DISTINCT user_id || '@' || strftime(ts, '%Y-%m-%d') AS tid, event_type || ':' || (props::JSON ->> '$.k') AS item FROM events
      WHERE date_trunc('day', ts) + INTERVAL 1 DAY <= (SELECT max(ts) FROM events) - INTERVAL 1 DAY""",
    "clicks": "SELECT DISTINCT event_type || ':' || (props::JSON ->> '$.k') AS tid, user_id || '@' || strftime(ts, '%Y-%m-%d') AS item FROM events",
    "traits": """SELECT DISTINCT c_custkey AS tid, item FROM (SELECT c_custkey, unnest(['nation:' || c_nationkey, c_mktsegment, CASE WHEN c_acctbal < 0 THEN 'owes' END]) AS item FROM customer)
      WHERE item IS NOT NULL""",
    "brand": "SELECT DISTINCT p_brand AS tid, l_orderkey::VARCHAR AS item FROM lineitem JOIN part ON l_partkey = p_partkey",
    "orders": "SELECT DISTINCT l_orderkey AS tid, p_brand AS item FROM lineitem JOIN part ON l_partkey = p_partkey",
}
CELLS = """cells AS (SELECT vec_id, pos, CASE WHEN v > 0.2::DOUBLE THEN '+' WHEN v < -0.2::DOUBLE THEN '-' END AS sign
  FROM (SELECT vec_id, unnest(range(len(embedding))) AS pos, unnest(embedding)::DOUBLE AS v FROM embeddings) WHERE v > 0.2::DOUBLE OR v < -0.2::DOUBLE)"""
LEVELS = """q AS (SELECT c_nationkey AS nation, l_partkey AS part, sum(l_quantity) AS q FROM lineitem JOIN orders ON l_orderkey = o_orderkey
  JOIN customer ON o_custkey = c_custkey GROUP BY 1, 2),
means AS (SELECT part, count(*) AS cnt, sum(q) AS tot FROM q GROUP BY part),
levels AS (SELECT nation, part, CASE WHEN q * cnt > tot * exp(0.2) THEN '+' ELSE '-' END AS sign FROM q JOIN means USING (part)
  WHERE q * cnt > tot * exp(0.2) OR q * cnt < tot * exp(-0.2))"""
NEEDS = {"expr": CELLS + ", ", "genes": CELLS + ", ", "nation": LEVELS + ", "}


def literal_tx(rows: dict[int, str]) -> str:
    return "SELECT * FROM (VALUES " + ", ".join(f"({k}::BIGINT, '{i}')" for k, items in rows.items() for i in items) + ") AS v(tid, item)"


TX |= {"three": literal_tx(THREE_ROWS), "eight": literal_tx(EIGHT_ROWS)}


def head(name: str) -> str:
    """WITH clause that defines tx(tid, item)."""
    return f"WITH RECURSIVE {NEEDS.get(name, '')}tx AS ({TX[name]})"


def dual(name: str, s: int) -> str:
    """Adds closed(m, support) over bit masks, and cov(item, m)."""
    return f"""{head(name)},
rows_ AS (SELECT tid, row_number() OVER (ORDER BY tid) - 1 AS k FROM (SELECT DISTINCT tid FROM tx)),
cov AS (SELECT item, bit_or(1::UBIGINT << k::UBIGINT) AS m FROM tx JOIN rows_ USING (tid) GROUP BY item HAVING count(*) >= {s}),
base AS (SELECT DISTINCT m FROM cov),
masks(m) AS (SELECT m FROM base UNION SELECT masks.m & base.m FROM masks, base WHERE bit_count(masks.m & base.m) >= {s}),
closed AS (SELECT list(item ORDER BY item) AS items, masks.m AS m, any_value(bit_count(masks.m))::BIGINT AS support
  FROM masks JOIN cov ON cov.m & masks.m = masks.m GROUP BY masks.m)"""


def primal(name: str, s: int | str) -> str:
    """Adds closed(items, support) from intersections of rows."""
    return f"""{head(name)},
often AS (SELECT item FROM tx GROUP BY item HAVING count(*) >= {s}),
packed AS (SELECT tid, list(item ORDER BY item) AS items FROM tx JOIN often USING (item) GROUP BY tid),
base AS (SELECT DISTINCT items FROM packed),
meets(items) AS (SELECT items FROM base UNION
  SELECT list_sort(list_intersect(meets.items, base.items)) FROM meets, base WHERE len(list_intersect(meets.items, base.items)) > 0),
closed AS (SELECT meets.items, count(*)::BIGINT AS support FROM meets JOIN packed ON list_has_all(packed.items, meets.items) GROUP BY meets.items HAVING count(*) >= {s})"""


SETS = "SELECT array_to_string(items, '|') AS itemset, len(items)::BIGINT AS size, support FROM closed"


def closed_sets(name: str, s: int | str, form: str = "dual") -> str:
    return (dual if form == "dual" else primal)(name, s) + "\n" + SETS
