"""The workload queries in DuckDB SQL."""

from __future__ import annotations

from ..sources.tables import SNAPSHOTS

WEIGHT = "CAST(round(1e6 * (ln(1 + l_tax) - ln(1 - l_discount) + 0.01 * ln(l_extendedprice / (l_quantity * p_retailprice)))) AS BIGINT)"
SOUND = "l_quantity > 0 AND l_extendedprice > 0 AND p_retailprice > 0 AND u <> v"


def lv(graph: str = "N", before: str | None = None, name: str = "lv") -> str:
    """A common table of levels."""
    when = f"WHERE l_shipdate < TIMESTAMP '{before}'" if before else ""
    if graph == "N":
        ends = f"""SELECT s_nationkey AS u, c_nationkey AS v, l_tax, l_discount, l_extendedprice, l_quantity, p_retailprice
          FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey
          JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey {when}"""
    else:
        vertex = "l_partkey" if graph == "P" else "CAST(regexp_extract(p_brand, '(\\d+)', 1) AS INTEGER)"
        ends = f"""SELECT {vertex} AS u, lead({vertex}) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice) AS v,
          l_tax, l_discount, l_extendedprice, l_quantity, p_retailprice FROM lineitem JOIN part ON l_partkey = p_partkey {when}"""
    return f"""{name} AS (SELECT u, v, w, CAST(sum(volume) AS BIGINT) AS c, count(*) AS n
      FROM (SELECT u, v, {WEIGHT} AS w, CAST(l_quantity AS BIGINT) AS volume FROM ({ends}) WHERE {SOUND})
      WHERE w IS NOT NULL AND volume > 0 GROUP BY u, v, w)"""


LV = lv()
HUBS = "hubs AS (SELECT vertex, CAST(sum(n) AS BIGINT) AS lines FROM (SELECT u AS vertex, n FROM lv UNION ALL SELECT v, n FROM lv) GROUP BY vertex)"
STEPS = "steps AS (SELECT *, CAST(sum(c) OVER (PARTITION BY u, v ORDER BY w) AS BIGINT) AS cum, CAST(row_number() OVER (PARTITION BY u, v ORDER BY w) AS INTEGER) AS place FROM lv)"
PAIR = f"{LV}, {HUBS}, busy AS (SELECT vertex, row_number() OVER (ORDER BY lines DESC, vertex) AS p FROM hubs), ask AS (SELECT max(vertex) FILTER (p = 1) AS s, max(vertex) FILTER (p = 2) AS t FROM busy)"
def routes(hops: int = 3) -> str:
    """Candidates of the flagship pair and their prices."""
    return f"""{PAIR}, pairs AS (SELECT DISTINCT u, v FROM lv),
path AS (
  SELECT [s] AS vertices, s AS here, 0 AS hops FROM ask
  UNION ALL
  SELECT list_append(vertices, v), v, hops + 1 FROM path CROSS JOIN ask JOIN pairs ON u = here
  WHERE hops < {hops} AND here <> t AND NOT list_contains(vertices, v)
), routes AS (SELECT row_number() OVER (ORDER BY hops, vertices) AS route_id, hops, vertices FROM path, ask WHERE here = t),
legs AS (SELECT route_id, hops, vertices[i] AS u, vertices[i + 1] AS v FROM (SELECT *, unnest(range(1, hops + 1)) AS i FROM routes) AS at_hop),
{STEPS}, fronts AS (SELECT u, v, w, cum AS residual FROM steps WHERE place = 1),
priced AS (SELECT route_id, hops, CAST(sum(w) AS BIGINT) AS key, min(residual) AS bottleneck FROM legs JOIN fronts USING (u, v) GROUP BY route_id, hops)"""


ROUTES = routes()
STATS = """SELECT *, round(pairs / (vertices * (vertices - 1)), 6) AS density_pairs, round(levels / (vertices * (vertices - 1)), 6) AS density_levels{1} FROM (SELECT count(*) AS levels, count(DISTINCT (u, v)) AS pairs,
 (SELECT count(*) FROM (SELECT u AS x FROM {0} UNION SELECT v FROM {0})) AS vertices,
 (SELECT max(k) FROM (SELECT count(*) AS k FROM (SELECT u AS x FROM {0} UNION ALL SELECT v FROM {0}) GROUP BY x)) AS max_degree FROM {0})"""


CHEAPEST = """SELECT leg.route_id AS best, CAST(sum(w) AS BIGINT) AS cost, min(cum - f.used[g]) AS room
      FROM leg JOIN numbered USING (g) WHERE low <= f.used[g] AND f.used[g] < cum
      GROUP BY leg.route_id, leg.hops HAVING count(*) = leg.hops ORDER BY cost, best LIMIT 1"""
DRAWN = """SELECT best, cost, room FROM (
        SELECT leg.route_id AS best, CAST(sum(w) AS BIGINT) AS cost, min(cum - f.used[g]) AS room, row_number() OVER (ORDER BY leg.route_id) - 1 AS p, count(*) OVER () AS m
        FROM leg JOIN numbered USING (g) WHERE low <= f.used[g] AND f.used[g] < cum GROUP BY leg.route_id, leg.hops HAVING count(*) = leg.hops
      ) WHERE p = CAST('0x' || substr(md5('2-' || CAST(f.step + 1 AS VARCHAR)), 1, 8) AS BIGINT) % m"""


def loop(hops: int = 3, q: int = 2000, chosen: str = CHEAPEST) -> str:
    """The whole loop: the state is what was consumed of every ladder."""
    return f"""WITH RECURSIVE {routes(hops)},
number AS (SELECT u, v, row_number() OVER (ORDER BY u, v) AS g FROM pairs),
walk AS (SELECT route_id, hops, list(g) AS ladders FROM legs JOIN number USING (u, v) GROUP BY route_id, hops),
numbered AS (SELECT g, w, cum, cum - c AS low FROM steps JOIN number USING (u, v) WHERE cum - c <= {q}),
leg AS (SELECT route_id, hops, g FROM legs JOIN number USING (u, v)),
fill AS (
  SELECT 0 AS step, CAST({q} AS BIGINT) AS remaining, list_transform(range((SELECT count(*) FROM number)), lambda x: CAST(0 AS BIGINT)) AS used,
    CAST(NULL AS BIGINT) AS route_id, CAST(NULL AS BIGINT) AS amount, CAST(NULL AS BIGINT) AS key
  UNION ALL
  SELECT step + 1, remaining - taken, list_transform(used, lambda x, i: x + CASE WHEN list_contains(ladders, i) THEN taken ELSE 0 END), best, taken, cost
  FROM (
    SELECT f.step, f.remaining, f.used, b.best, b.cost, least(b.room, f.remaining) AS taken, walk.ladders
    FROM fill f, LATERAL (
      {chosen}
    ) b JOIN walk ON walk.route_id = b.best WHERE f.remaining > 0
  )
)
SELECT CAST(step AS INTEGER) AS step, route_id, amount, key FROM fill WHERE step > 0"""


LOOP = loop()

ORACLE_SQL: dict[str, str] = {
    "graph_levels_n": f"WITH {LV} SELECT u, v, w, c FROM lv",
    "graph_levels_b": f"WITH {lv('B')} SELECT u, v, w, c FROM lv",
    "graph_levels_p": f"WITH {lv('P')} SELECT u, v, w, c FROM lv",
    "ladder_steps": f"WITH {LV}, {STEPS} SELECT CAST(u AS BIGINT) * 2147483648 + v AS gid, u, v, w, c, place, cum FROM steps",
    "front_initial": f"WITH {LV}, {STEPS} SELECT u, v, w, cum AS residual FROM steps WHERE place = 1",
    "graph_stats": f"WITH {LV} {STATS.format('lv', '')}",
    "snapshot_stats": "WITH " + ", ".join(lv(before=b, name=f"lv{i}") for i, b in SNAPSHOTS.items()) + " " + " UNION ALL ".join(STATS.format(f"lv{i}", f", {i} AS snapshot") for i in SNAPSHOTS),
    "depth_profile": f"WITH {LV} SELECT round(avg(CASE WHEN c < 3 THEN 1.0 ELSE 0.0 END), 6) AS share_below, quantile_cont(c, 0.5) AS median, max(c) AS deepest FROM lv",
    "hub_vertices": f"WITH {LV}, {HUBS} SELECT vertex, lines FROM hubs",
    "query_set": f"WITH {PAIR}, ends AS (SELECT s AS h, vertex AS x FROM ask, hubs WHERE vertex <> s), both_ways AS (SELECT h AS s, x AS t FROM ends UNION ALL SELECT x, h FROM ends) SELECT CAST(s AS BIGINT) * 2147483648 + t AS query_id, s, t, CAST(2000 AS BIGINT) AS q FROM both_ways",
    "candidate_growth": f"WITH RECURSIVE {ROUTES} SELECT hops, count(*) AS routes FROM routes GROUP BY hops",
    "route_prices": f"WITH RECURSIVE {ROUTES} SELECT route_id, hops, key, bottleneck FROM priced",
    "hot_split": f"WITH RECURSIVE {ROUTES} SELECT route_id, key, CAST(row_number() OVER o AS INTEGER) AS place, row_number() OVER o <= 64 AS hot FROM priced WINDOW o AS (ORDER BY key, route_id)",
    "bands_rank": f"WITH RECURSIVE {ROUTES} SELECT route_id, key, CAST(ntile(20) OVER (ORDER BY key, route_id) AS INTEGER) AS band FROM priced",
    "affected_per_ladder": f"WITH RECURSIVE {ROUTES} SELECT CAST(u AS BIGINT) * 2147483648 + v AS gid, count(*) AS routes FROM legs GROUP BY u, v",
    "route_dispersion": f"WITH RECURSIVE {ROUTES} SELECT s, t, round(quantile_cont(exp(-key / 1e6), 0.99) / quantile_cont(exp(-key / 1e6), 0.01), 6) AS p99_p1, round(avg(exp(-key / 1e6)) / max(exp(-key / 1e6)), 6) AS mean_to_best, count(*) AS routes FROM priced, ask GROUP BY s, t",
    "routes_meet": f"WITH RECURSIVE {routes(4)} SELECT route_id, hops, array_to_string(vertices, '-') AS path FROM routes",
    "hot_split_kll": f"WITH RECURSIVE {ROUTES} SELECT route_id, key, CAST(row_number() OVER o AS INTEGER) AS place FROM priced WINDOW o AS (ORDER BY key, route_id) QUALIFY row_number() OVER o <= 64",
    "bands_quantile": f"WITH RECURSIVE {ROUTES} SELECT route_id, key, CAST(floor((rank() OVER (ORDER BY key) - 1) * 20 / count(*) OVER ()) + 1 AS INTEGER) AS band FROM priced",
    "bands_range": f"WITH RECURSIVE {ROUTES} SELECT route_id, key, CAST(floor((key - min(key) OVER ()) * 20 / (max(key) OVER () - min(key) OVER () + 1)) + 1 AS INTEGER) AS band FROM priced",
    "bands_geometric": f"WITH RECURSIVE {ROUTES}, placed AS (SELECT route_id, key, row_number() OVER (ORDER BY key, route_id) AS p FROM priced) SELECT route_id, key, CAST(1 + least(5, floor(log2((p - 1) // 16 + 1))) AS INTEGER) AS band FROM placed",
    "front_after_fills": f"WITH {LV}, {STEPS}, taken AS (SELECT u, v, CAST((u * 31 + v * 17) % 400 AS BIGINT) AS x FROM steps WHERE place = 1) SELECT u, v, w, cum - x AS residual, place FROM steps JOIN taken USING (u, v) WHERE cum > x AND cum - c <= x",
    "levels_skewed": f"WITH {LV}, {STEPS} SELECT u, v, w, CAST(ceil(c / CAST(place AS DOUBLE)) AS BIGINT) AS c FROM steps",
    "degree_classes": f"WITH {lv('P')}, ends AS (SELECT u AS x FROM lv UNION ALL SELECT v FROM lv), degree AS (SELECT x, count(*) AS d FROM ends GROUP BY x), placed AS (SELECT x, d, percent_rank() OVER (ORDER BY d) AS p FROM degree) SELECT CASE WHEN p >= 0.999 THEN 'high' WHEN p < 0.5 THEN 'low' ELSE 'middle' END AS class, count(*) AS vertices, min(d) AS least, max(d) AS most, round(avg(d), 6) AS mean FROM placed GROUP BY ALL",
    "fills_random": loop(chosen=DRAWN),
    "fills_budget": f"SELECT * FROM ({LOOP}) WHERE step <= 40",
    "executed_in_budget": f"SELECT CAST(sum(amount) FILTER (step <= 40) AS BIGINT) AS executed, CAST(sum(amount) AS BIGINT) AS executable, round(100 * sum(amount) FILTER (step <= 40) / 2000.0, 4) AS of_demand, round(100.0 * sum(amount) FILTER (step <= 40) / sum(amount), 4) AS of_executable FROM ({LOOP})",
    "selection_top": f"SELECT route_id, count(*) AS fills FROM ({LOOP}) GROUP BY route_id ORDER BY fills DESC, route_id LIMIT 20",
    "slippage": f"SELECT CAST(sum(amount) AS BIGINT) AS executed, round(sum(amount * exp(-key / 1e6)) / sum(amount), 6) AS realized, round(exp(-min(key) / 1e6), 6) AS quoted FROM ({LOOP})",
    "fills_adaptive_h4": loop(4, 5000),
    **{name: LOOP for name in ("fills_geometric", "fills_no_incidence", "fills_eager_bottleneck")},
    **{name: LOOP for name in ("fills_full_rerank", "fills_two_set", "fills_banded", "fills_adaptive", "fills_depth_first")},
}
