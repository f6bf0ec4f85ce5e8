"""Common table expressions of the oracle SQL (DuckDB), joined by ``sql``."""

from __future__ import annotations

VERTICES = "vertices AS (SELECT n_nationkey AS v, n_regionkey AS r, n_nationkey // 5 AS c FROM nation)"
EDGES = """edges AS (
  SELECT CAST(row_number() OVER (ORDER BY a.v, b.v) - 1 AS INTEGER) AS edge_id, a.v AS src, b.v AS dst
  FROM vertices a JOIN vertices b ON abs(a.r - b.r) + abs(a.c - b.c) = 1)"""
NB1 = """nb1 AS (
  SELECT a.edge_id, b.edge_id AS nbr FROM edges a, edges b
  WHERE a.edge_id = b.edge_id OR (a.dst = b.src AND a.src <> b.dst) OR (a.src = b.dst AND a.dst <> b.src))"""
COSTS = "costs AS (SELECT CAST(user_id % 80 AS INTEGER) AS edge_id, ts, value AS cost, event_id AS rec_id FROM events)"
MINUTES = "(epoch_us(ts) - epoch_us(TIMESTAMP '2024-01-01 00:00:00')) // 60000000"


def sql(*parts: str, final: str) -> str:
    return "WITH RECURSIVE " + ",\n".join(parts) + "\n" + final


def assigned(alpha: int, start: int = 0, end: int = 1440, source: str = "costs", name: str = "assigned") -> str:
    return f"""{name} AS (
  SELECT * EXCLUDE (mi), CAST(mi // {alpha} AS BIGINT) AS abs_interval, CAST((mi % 1440 - {start}) // {alpha} AS INTEGER) AS slot, CAST(mi // 1440 AS INTEGER) AS period_id
  FROM (SELECT *, {MINUTES} AS mi FROM {source}) WHERE mi % 1440 >= {start} AND mi % 1440 < {end})"""


SERIES = """series AS (
  SELECT edge_id, abs_interval, slot, period_id, count(*) AS n, sum(cost) AS total FROM assigned GROUP BY ALL)"""

#: The planted model: Gaussians (20, 225) and (80, 1600), two states, default state slot mod 2, eps 0.02, hourly.
PDF_A, PDF_B = "exp(-(cost - 20) * (cost - 20) / 450) / sqrt(2 * pi() * 225)", "exp(-(cost - 80) * (cost - 80) / 3200) / sqrt(2 * pi() * 1600)"
LOGLIK = f"""loglik AS (
  SELECT edge_id, abs_interval, slot, period_id, sum(ln(0.9 * {PDF_A} + 0.1 * {PDF_B})) AS l0, sum(ln(0.1 * {PDF_A} + 0.9 * {PDF_B})) AS l1
  FROM assigned GROUP BY ALL)"""
SEEN = """seen AS (
  SELECT edge_id, abs_interval, slot, period_id, 1 / (1 + exp(ln(CASE WHEN slot % 2 = 1 THEN 0.98 ELSE 0.02 END) + l1 - ln(CASE WHEN slot % 2 = 0 THEN 0.98 ELSE 0.02 END) - l0)) AS p0
  FROM loglik)"""
DENSE = """dense AS (
  SELECT CAST(e.e AS INTEGER) AS edge_id, u.u, coalesce(s.p0, CASE WHEN u.u % 24 % 2 = 0 THEN 0.98 ELSE 0.02 END) AS p0
  FROM range(80) e(e) CROSS JOIN range(720) u(u) LEFT JOIN seen s ON s.edge_id = e.e AND s.abs_interval = u.u),
b AS (SELECT edge_id, u, 0 AS x, p0 AS p FROM dense UNION ALL SELECT edge_id, u, 1, 1 - p0 FROM dense)"""
PLANTED = (COSTS, assigned(60), LOGLIK, SEEN, DENSE)
NET = (VERTICES, EDGES, NB1)
#: Exact table of order one by folding the neighbors' states into a growing configuration.
O1 = """nbp AS (SELECT edge_id, nbr, row_number() OVER (PARTITION BY edge_id ORDER BY nbr) AS pos, count(*) OVER (PARTITION BY edge_id) AS k FROM nb1),
grow(edge_id, u, pos, k, config, w) AS (
  SELECT n.edge_id, b.u, n.pos, n.k, CAST(b.x AS VARCHAR), b.p FROM nbp n JOIN b ON b.edge_id = n.nbr WHERE n.pos = 1
  UNION ALL
  SELECT g.edge_id, g.u, n.pos, g.k, g.config || CAST(b.x AS VARCHAR), g.w * b.p
  FROM grow g JOIN nbp n ON n.edge_id = g.edge_id AND n.pos = g.pos + 1 JOIN b ON b.edge_id = n.nbr AND b.u = g.u),
whole AS (SELECT edge_id, u, config, w FROM grow WHERE pos = k),
o1 AS (
  SELECT g.edge_id, g.config, sum(g.w) AS mass, sum(g.w * d.p0) / sum(g.w) AS next0
  FROM whole g JOIN dense d ON d.edge_id = g.edge_id AND d.u = g.u + 1 GROUP BY ALL)"""
PAIRS = """pairs AS (
  SELECT n.edge_id, n.nbr, b.x AS prev, sum(b.p * d.p0) / sum(b.p) AS next0
  FROM nb1 n JOIN b ON b.edge_id = n.nbr JOIN dense d ON d.edge_id = n.edge_id AND d.u = b.u + 1 GROUP BY ALL)"""


def _theta_round(i: int) -> str:
    return f"""th{i + 1} AS MATERIALIZED (SELECT edge_id, nbr, avg(th * l0 / m0 * a0 + th * l1 / m1 * (1 - a0)) AS th FROM (
  SELECT l.*, t.th, sum(t.th * l0) OVER (PARTITION BY l.edge_id, l.u) AS m0, sum(t.th * l1) OVER (PARTITION BY l.edge_id, l.u) AS m1
  FROM nblaws l JOIN th{i} t ON t.edge_id = l.edge_id AND t.nbr = l.nbr) GROUP BY ALL)"""


#: Weights of the neighbors in the additive law after twenty rounds of expectation maximisation from equal ones.
THETA = (
    """nblaws AS MATERIALIZED (SELECT p.edge_id, p.nbr, b.u, sum(b.p * p.next0) AS l0, sum(b.p * (1 - p.next0)) AS l1, any_value(d.p0) AS a0
  FROM pairs p JOIN b ON b.edge_id = p.nbr AND b.x = p.prev JOIN dense d ON d.edge_id = p.edge_id AND d.u = b.u + 1 GROUP BY ALL)""",
    "th0 AS MATERIALIZED (SELECT edge_id, nbr, 1.0 / count(*) OVER (PARTITION BY edge_id) AS th FROM nb1)",
    *[_theta_round(i) for i in range(20)],
    "theta AS MATERIALIZED (SELECT * FROM th20)",
)
