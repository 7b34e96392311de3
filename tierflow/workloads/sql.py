"""DuckDB SQL of the graphs and methods, independent of how Spark computes them."""

from __future__ import annotations

from tierflow.functions.weights import HEAVY, pair_hash_sql

PARTS = "(SELECT count(*) FROM part)"
PAIRS = {
    "supply": f"SELECT DISTINCT l_partkey AS a, l_suppkey + {PARTS} AS b FROM lineitem",
    "purchase": f"SELECT DISTINCT l_partkey AS a, o_custkey + {PARTS} AS b FROM lineitem JOIN orders ON l_orderkey = o_orderkey",
    "copart": "SELECT DISTINCT x.l_partkey AS a, y.l_partkey AS b FROM lineitem x JOIN lineitem y ON x.l_orderkey = y.l_orderkey AND x.l_partkey < y.l_partkey",
    "handoff": "SELECT DISTINCT user_id AS a, nxt AS b FROM (SELECT user_id, lead(user_id) OVER (ORDER BY ts, event_id) AS nxt FROM events) WHERE nxt <> user_id",
    "userkey": "SELECT DISTINCT user_id AS a, CAST(json_extract_string(props, '$.k') AS BIGINT) + 1000000 AS b FROM events",
    "orderpart": f"SELECT DISTINCT l_partkey AS a, l_orderkey + {PARTS} AS b FROM lineitem",
    "successive": "SELECT DISTINCT a.o_custkey AS a, b.o_custkey AS b FROM orders a JOIN orders b ON b.o_orderkey = a.o_orderkey + 1 WHERE a.o_custkey <> b.o_custkey",
    "geo": "SELECT CAST(n_nationkey + 100 AS BIGINT) AS a, CAST(n_regionkey AS BIGINT) AS b FROM nation UNION SELECT s_suppkey + 1000, CAST(s_nationkey + 100 AS BIGINT) FROM supplier",
    "page_link": "SELECT a.id AS a, b.id AS b FROM links JOIN names a ON a.name = links.url JOIN names b ON b.name = links.href WHERE a.id <> b.id",
}
LINKS = """links AS (SELECT DISTINCT url, unnest(regexp_extract_all(html, 'href="([^"]+)"', 1)) AS href FROM pages),
names AS (SELECT name, row_number() OVER (ORDER BY name) - 1 AS id FROM (SELECT url AS name FROM links WHERE url <> href UNION SELECT href FROM links WHERE url <> href)), """


def edges(name: str, directed: bool = False) -> str:
    """CTEs that end in ``edges(src, dst)``."""
    head = (LINKS if name == "page_link" else "") + f"pairs AS ({PAIRS[name]}), "
    return head + ("edges AS (SELECT a AS src, b AS dst FROM pairs)" if directed else "edges AS (SELECT a AS src, b AS dst FROM pairs UNION SELECT b, a FROM pairs)")


VERTICES = "vertices AS (SELECT src AS id FROM edges UNION SELECT dst FROM edges)"


def weighted(name: str, family: str, directed: bool = False) -> str:
    """CTEs that end in ``wedges(src, dst, w)`` and ``vertices(id)``."""
    bound = str(HEAVY) if family == "heavy" else "(SELECT greatest(2, CAST(floor(log2(count(*))) AS BIGINT)) FROM vertices)"
    w = f"1 + {pair_hash_sql('least(src, dst)', 'greatest(src, dst)')} % ({bound} - 1)"
    return f"{edges(name, directed)}, {VERTICES}, wedges AS MATERIALIZED (SELECT src, dst, CAST({w} AS BIGINT) AS w FROM edges)"


def peel(name: str) -> str:
    """CTEs that end in ``peel(r, id, d, core)``, the state after each round, and ``cores(id, core)``."""
    return f"""{edges(name)}, peel AS (
      SELECT CAST(0 AS BIGINT) AS r, src AS id, CAST(count(*) AS BIGINT) AS d, CAST(NULL AS BIGINT) AS core FROM edges GROUP BY src
      UNION ALL
      SELECT p.r + 1, p.id, CASE WHEN p.core IS NULL AND p.d > m.k THEN greatest(m.k, p.d - coalesce(t.c, 0)) ELSE p.d END,
             CASE WHEN p.core IS NULL AND p.d = m.k THEN m.k ELSE p.core END
      FROM peel p CROSS JOIN (SELECT min(d) AS k FROM peel WHERE core IS NULL) m
      LEFT JOIN (
        SELECT e.dst, count(*) AS c FROM edges e JOIN peel f ON f.id = e.src
        WHERE f.core IS NULL AND f.d = (SELECT min(d) FROM peel WHERE core IS NULL) GROUP BY e.dst
      ) t ON t.dst = p.id
      WHERE m.k IS NOT NULL
    ), cores AS (SELECT id, core FROM peel WHERE r = (SELECT max(r) FROM peel))"""


def core_query(name: str, select: str) -> str:
    return f"WITH RECURSIVE {peel(name)} {select}"


def distances(name: str, family: str, source: int = 0, directed: bool = False) -> str:
    """CTEs that end in ``found(id, dist)``, with a null distance where there is no path."""
    return f"""{weighted(name, family, directed)}, walk(v, dist) USING KEY (v) AS (
      SELECT CAST({source} AS BIGINT), CAST(0 AS BIGINT)
      UNION
      SELECT e.dst, CAST(min(t.dist + e.w) AS BIGINT) FROM walk t JOIN wedges e ON e.src = t.v LEFT JOIN recurring.walk o ON o.v = e.dst
      WHERE o.dist IS NULL OR t.dist + e.w < o.dist GROUP BY e.dst
    ), found AS (SELECT id, dist FROM vertices LEFT JOIN walk ON v = id)"""


def distance_query(name: str, family: str, select: str = "SELECT id, dist FROM found", **how) -> str:
    return f"WITH RECURSIVE {distances(name, family, **how)} {select}"


def levels_query(name: str, select: str) -> str:
    return f"""WITH RECURSIVE {edges(name)}, {VERTICES}, walk(v, level) USING KEY (v) AS (
      SELECT CAST(0 AS BIGINT), CAST(0 AS BIGINT)
      UNION
      SELECT e.dst, CAST(min(t.level + 1) AS BIGINT) FROM walk t JOIN edges e ON e.src = t.v LEFT JOIN recurring.walk o ON o.v = e.dst
      WHERE o.level IS NULL OR t.level + 1 < o.level GROUP BY e.dst
    ) {select}"""


def components_query(head: str, select: str) -> str:
    """``head``: CTEs with ``edges`` and ``vertices``."""
    return f"""WITH RECURSIVE {head}, walk(v, c) USING KEY (v) AS (
      SELECT id, id FROM vertices
      UNION
      SELECT e.dst, min(t.c) FROM walk t JOIN edges e ON e.src = t.v JOIN recurring.walk o ON o.v = e.dst WHERE t.c < o.c GROUP BY e.dst
    ) {select}"""


SYSTEMS = {
    "supplier_part": "SELECT DISTINCT l_suppkey AS set_id, l_partkey AS elem_id FROM lineitem",
    "customer_part": "SELECT DISTINCT o_custkey AS set_id, l_partkey AS elem_id FROM lineitem JOIN orders ON l_orderkey = o_orderkey",
}


def system(name: str) -> str:
    """CTEs that end in ``holds(set_id, elem_id)``."""
    if name in SYSTEMS:
        return f"holds AS ({SYSTEMS[name]})"
    return f"{edges(name)}, holds AS (SELECT src AS set_id, dst AS elem_id FROM edges)"


def cover_query(name: str, eps: float, select: str = "SELECT DISTINCT a AS set_id, b AS won FROM cover WHERE kind = 1", prices: str | None = None) -> str:
    """The cover by rounds over the pairs that are left, with counts taken afresh each round; ``prices``: SQL of ``set_id, cost``."""
    number = f"CAST(floor(ln({{}} / price) / ln(1 + CAST({eps} AS DOUBLE)) + 1e-9) AS BIGINT)"
    prices = prices or "SELECT DISTINCT set_id, 1 AS cost FROM holds"
    return f"""WITH RECURSIVE {system(name)}, prices AS MATERIALIZED (SELECT CAST(set_id AS BIGINT) AS p, CAST(cost AS DOUBLE) AS price FROM ({prices})), cover AS (
      SELECT 0 AS kind, CAST(set_id AS BIGINT) AS a, CAST(elem_id AS BIGINT) AS b FROM holds
      UNION ALL
      SELECT CASE WHEN joins THEN 1 ELSE 0 END, a, CASE WHEN joins THEN won ELSE b END
      FROM (
        SELECT *, max(CASE WHEN joins AND own = a THEN 1 ELSE 0 END) OVER (PARTITION BY b) AS gone
        FROM (
          SELECT *, won > 0 AND {number.format('greatest(won, 1)')} >= best - 1 AS joins
          FROM (
            SELECT *, CAST(sum(CASE WHEN own = a THEN 1 ELSE 0 END) OVER (PARTITION BY a) AS BIGINT) AS won
            FROM (
              SELECT *, min(CASE WHEN bucket = best THEN a END) OVER (PARTITION BY b) AS own
              FROM (
                SELECT *, max(bucket) OVER () AS best
                FROM (SELECT a, b, price, {number.format('count(*) OVER (PARTITION BY a)')} AS bucket FROM cover JOIN prices ON p = a WHERE kind = 0)
              )
            )
          )
        )
      ) WHERE joins OR gone = 0
    ) {select}"""


def microbenchmark(n: str, buckets: int, degree: int = 8, mirrored: bool = False) -> str:
    """``step, bucket, id`` of every extraction; ``n`` is an SQL expression."""
    near = pair_hash_sql("s.id", "j")
    return _halving(
        f"""ids AS (SELECT unnest(range(CAST({n} AS BIGINT))) AS id),
    near AS MATERIALIZED (SELECT DISTINCT s.id AS s, {near} % CAST({n} AS BIGINT) AS v FROM ids s, range({degree}) AS t(j))""",
        buckets,
        mirrored,
    )


def microbenchmark_on(name: str, buckets: int, mirrored: bool = False) -> str:
    """The same over a directed graph of the tables."""
    return _halving(f"{edges(name, True)}, ids AS (SELECT src AS id FROM edges UNION SELECT dst FROM edges), near AS MATERIALIZED (SELECT src AS s, dst AS v FROM edges)", buckets, mirrored)


def _halving(head: str, buckets: int, mirrored: bool) -> str:
    """``head``: CTEs with ``ids(id)`` and ``near(s, v)``."""
    start = pair_hash_sql("id", "97")
    shown = f"{buckets - 1} - m" if mirrored else "m"
    return f"""WITH RECURSIVE {head},
    run AS (
      SELECT CAST(0 AS BIGINT) AS step, id, CAST({start} % {buckets} AS BIGINT) AS d, CAST(NULL AS BIGINT) AS m FROM ids
      UNION ALL
      SELECT r.step + 1, r.id,
             CASE WHEN r.d = k.m THEN -1 WHEN r.d > k.m AND t.v IS NOT NULL THEN greatest(k.m, r.d // 2) ELSE r.d END,
             CASE WHEN r.d = k.m THEN k.m END
      FROM run r CROSS JOIN (SELECT min(d) AS m FROM run WHERE d >= 0) k
      LEFT JOIN (SELECT DISTINCT near.v FROM near JOIN run f ON f.id = near.s WHERE f.d = (SELECT min(d) FROM run WHERE d >= 0)) t ON t.v = r.id
      WHERE k.m IS NOT NULL
    ) SELECT step, CAST({shown} AS BIGINT) AS bucket, id FROM run WHERE m IS NOT NULL"""
