"""DuckDB building blocks: the stand-in networks and keyed recursions that the oracles share."""

from __future__ import annotations


def road(table: str = "customer", key: str = "c_custkey", amount: str = "c_acctbal", coarse: bool = True) -> str:
    weight = "1 + (m // 100) % 9" if coarse else "10 + (m // 100) % 90"
    return f"""
pts AS (SELECT CAST({key} AS BIGINT) AS node, CAST(round(abs({amount}) * 100) AS BIGINT) AS amount FROM {table}),
side AS (SELECT CAST(ceil(sqrt(count(*))) AS BIGINT) AS k FROM pts),
raw AS (SELECT a.node AS u, b.node AS v, a.amount + 3 * b.amount AS m FROM side, pts a JOIN pts b ON b.node = a.node + 1 WHERE a.node // k = b.node // k
        UNION ALL SELECT a.node, b.node, a.amount + 3 * b.amount FROM side, pts a, pts b WHERE b.node = a.node + k),
edges AS (SELECT u, v, {weight} AS w FROM raw WHERE m % 100 >= 20),
arcs AS (SELECT u, v, CAST(min(w) AS BIGINT) AS w FROM (SELECT u, v, w FROM edges UNION ALL SELECT v, u, w FROM edges) GROUP BY u, v)"""


def marked(segments: tuple[str, ...] = ("AUTOMOBILE", "BUILDING")) -> str:
    listed = ", ".join(f"'{s}'" for s in segments)
    return f"""
pref AS (SELECT CAST(c_custkey AS BIGINT) AS node FROM customer WHERE c_mktsegment IN ({listed})),
marked AS (SELECT u, v, w, p AS is_pref, CASE WHEN p THEN CAST(0 AS BIGINT) ELSE w END AS x
           FROM (SELECT u, v, w, u IN (SELECT node FROM pref) AND v IN (SELECT node FROM pref) AS p FROM arcs))"""


def queries(count: int, seed: int = 42) -> str:
    return f"""
q AS (SELECT * FROM (SELECT CAST(i AS BIGINT) AS qid, CAST((7919 * i + 13) % n AS BIGINT) AS s, CAST((104729 * i + {1009 * seed}) % n AS BIGINT) AS t
      FROM range({count}) r(i), (SELECT count(*) AS n FROM customer)) WHERE s <> t)"""


def keyed(name: str, seeds: str, arcs: str, weight: str, extra: str = "") -> str:
    """Least cost by (src, node)."""
    return f"""
{name}(src, node, cost) USING KEY (src, node) AS (
  {seeds}
  UNION
  SELECT f.src, a.v, CAST(min(f.cost + {weight}) AS BIGINT) FROM {name} f JOIN {arcs} a ON a.u = f.node LEFT JOIN recurring.{name} r ON r.src = f.src AND r.node = a.v
  WHERE (r.cost IS NULL OR f.cost + {weight} < r.cost) {extra} GROUP BY f.src, a.v)"""


def zones(name: str = "z", arcs: str = "marked") -> str:
    """(node, zone_id): least node of each component of preferred arcs."""
    return f"""
{name}(node, zone_id) USING KEY (node) AS (
  SELECT DISTINCT u, u FROM {arcs} WHERE is_pref
  UNION
  SELECT a.v, CAST(min(f.zone_id) AS BIGINT) FROM {name} f JOIN {arcs} a ON a.u = f.node AND a.is_pref LEFT JOIN recurring.{name} r ON r.node = a.v WHERE f.zone_id < r.zone_id GROUP BY a.v)"""


def detour(eps: str, source: str = "marked") -> str:
    """ans(qid, t, x, dist): least outside time within the limit, by (node, total time); ``eps`` is per mille, or NULL with a limit in q."""
    return f"""
{keyed("back", "SELECT DISTINCT t, t, CAST(0 AS BIGINT) FROM q", source, "a.w")},
lim AS (SELECT q.qid, q.s, q.t, b.cost AS dist, {eps} AS limit_t FROM q JOIN back b ON b.src = q.t AND b.node = q.s),
lab(qid, node, t, x) USING KEY (qid, node, t) AS (
  SELECT qid, s, CAST(0 AS BIGINT), CAST(0 AS BIGINT) FROM lim
  UNION
  SELECT f.qid, a.v, f.t + a.w, CAST(min(f.x + a.x) AS BIGINT) FROM lab f JOIN lim ON lim.qid = f.qid JOIN {source} a ON a.u = f.node JOIN back b ON b.src = lim.t AND b.node = a.v
  LEFT JOIN recurring.lab r ON r.qid = f.qid AND r.node = a.v AND r.t = f.t + a.w
  WHERE f.node <> lim.t AND f.t + a.w + b.cost <= lim.limit_t AND (r.x IS NULL OR f.x + a.x < r.x) GROUP BY f.qid, a.v, f.t + a.w),
best AS (SELECT lab.qid, min(lab.x) AS x FROM lab JOIN lim ON lim.qid = lab.qid AND lim.t = lab.node GROUP BY lab.qid),
ans AS (SELECT best.qid, CAST(min(lab.t) AS BIGINT) AS t, best.x, lim.dist FROM best JOIN lim USING (qid) JOIN lab ON lab.qid = best.qid AND lab.node = lim.t AND lab.x = best.x GROUP BY best.qid, best.x, lim.dist)"""


def golden() -> str:
    from zoneroute.sources.standins import GOLDEN, golden_id

    rows = ", ".join(f"({golden_id(u)}, {golden_id(v)}, {w}, {str(p).lower()})" for u, v, w, p in GOLDEN)
    return f"""
g0(u, v, w, is_pref) AS (VALUES {rows}),
garcs AS (SELECT CAST(u AS BIGINT) AS u, CAST(v AS BIGINT) AS v, CAST(w AS BIGINT) AS w, is_pref, CAST(CASE WHEN is_pref THEN 0 ELSE w END AS BIGINT) AS x FROM (SELECT * FROM g0 UNION ALL SELECT v, u, w, is_pref FROM g0))"""


def golden_routes() -> str:
    s, t = 11, 12
    return f"""{golden()},
routes(node, seen, t, x) AS (
  SELECT CAST({s} AS BIGINT), [CAST({s} AS BIGINT)], CAST(0 AS BIGINT), CAST(0 AS BIGINT)
  UNION ALL SELECT a.v, list_append(r.seen, a.v), r.t + a.w, r.x + a.x FROM routes r JOIN garcs a ON a.u = r.node WHERE r.node <> {t} AND NOT list_contains(r.seen, a.v)),
done AS (SELECT array_to_string(seen, ',') AS route, t, x FROM routes WHERE node = {t})"""


def full(*parts: str, select: str) -> str:
    return "WITH RECURSIVE " + ",".join(parts) + "\n" + select
