"""Registered queries of the forwarding-change engine, with their SQL oracles."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import workloads as W

NAMES = (
    "f0_fib_delta f0_edge_delta f0_reach_delta f0_waypoint_delta f0_batch_counts "
    "n1_igp_distance n1_igp_distance_rounds n1_igp_fib n1_link_down_fib_delta n1_cost_change_fib_delta n1_all_pairs_reach n1_reach_delta n1_reach_survives_single_failure n1_lost_by_failure n1_pairs_moved_by_failure n1_acl_reach n1_acl_reach_delta n1_balance_moved_by_failure n1_waypoint_survives "
    "n2_bgp_best_path_len n2_bgp_fib n2_multipath_fib n2_load_balance n2_load_balance_delta n2_survives_single_failure n3_reach_survives_single_failure "
    "n4_fib_snapshot n4_fib_delta n4_paired_updates n4_rule_effects n4_transfer_sizes n4_batched_triples n4_atoms n4_ec_count n4_ec_update n4_class_partition n4_lpm_lookup n4_acl_first_match "
    "n5_hourly_churn n5_churn_shares n5_failure_median n5_sessions n5_asof_cost n6_external_routes n6_external_fib select_best select_best_cascade select_multipath n7_line_changes w1_update_sizes w1_snapshot_changes w1_change_shares w1_update_cube w8_snapshots w8_update_sizes w8_trace n8_page_graph"
).split()


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {n: getattr(W, n) for n in NAMES} | W.N2_QUERIES


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What changes end to end when link 6-7 of the trade backbone fails."""
    return W.n1_reach_delta(spark, sf_dir)


N1 = """
trade AS (
  SELECT least(s_nationkey, c_nationkey) AS a, greatest(s_nationkey, c_nationkey) AS b, count(*) AS n
  FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey
  WHERE s_nationkey <> c_nationkey GROUP BY 1, 2),
ring AS (
  SELECT least(n_nationkey, (n_nationkey + 5) % 25) AS a, greatest(n_nationkey, (n_nationkey + 5) % 25) AS b FROM nation
  UNION SELECT least(n_nationkey, (n_nationkey + 1) % 25), greatest(n_nationkey, (n_nationkey + 1) % 25) FROM nation WHERE n_nationkey % 2 = 0),
more AS (SELECT a, b FROM trade WHERE NOT EXISTS (SELECT 1 FROM ring r WHERE r.a = trade.a AND r.b = trade.b) ORDER BY n DESC, a, b LIMIT 12),
und AS (SELECT e.a, e.b, 1 + coalesce(t.n, 0) % 10 AS cost FROM (SELECT * FROM ring UNION ALL SELECT * FROM more) e LEFT JOIN trade t ON t.a = e.a AND t.b = e.b),
links AS MATERIALIZED (
  SELECT u, v, cost, row_number() OVER (PARTITION BY u ORDER BY v) AS pu
  FROM (SELECT a AS u, b AS v, cost FROM und UNION ALL SELECT b, a, cost FROM und))"""


def _dist(name: str, links: str, bound: int = 60, cost: str = "cost") -> str:
    return f"""
{name}r(s, t, c) AS (
  SELECT DISTINCT u, u, CAST(0 AS BIGINT) FROM links UNION
  SELECT d.s, l.v, CAST(d.c + l.{cost} AS BIGINT) FROM {name}r d JOIN {links} l ON d.t = l.u WHERE d.c + l.{cost} <= {bound}),
{name} AS MATERIALIZED (SELECT s, t, min(c) AS c FROM {name}r GROUP BY 1, 2)"""


def _nh(name: str, links: str, dist: str, cost: str = "cost") -> str:
    """Least neighbour on a shortest path, for each (s, t)."""
    return f"""
{name} AS MATERIALIZED (
  SELECT d.s, d.t, min(l.v) AS nh FROM {dist} d JOIN {links} l ON l.u = d.s JOIN {dist} e ON e.s = l.v AND e.t = d.t
  WHERE d.s <> d.t AND l.{cost} + e.c = d.c GROUP BY 1, 2)"""


SUPPLIER_FIB = """
{name} AS (
  SELECT h.s AS node, 167772160 + 256 * s_suppkey AS lo, 24 AS plen, l.pu AS port
  FROM {nh} h JOIN supplier ON s_nationkey = h.t JOIN links l ON l.u = h.s AND l.v = h.nh
  UNION ALL SELECT s_nationkey, 167772160 + 256 * s_suppkey, 24, 100 FROM supplier)"""


def _fib(name: str, nh: str) -> str:
    return SUPPLIER_FIB.format(name=name, nh=nh)


def _minus(a: str, b: str, cols: str) -> str:
    return f"""SELECT *, CAST(-1 AS BIGINT) AS diff FROM (SELECT {cols} FROM {a} EXCEPT SELECT {cols} FROM {b})
UNION ALL SELECT *, CAST(1 AS BIGINT) FROM (SELECT {cols} FROM {b} EXCEPT SELECT {cols} FROM {a})"""


FIB_COLS = "CAST(node AS BIGINT) AS node, CAST(lo AS BIGINT) AS lo, CAST(plen AS BIGINT) AS plen, CAST(port AS BIGINT) AS port"


def _reach(name: str, nh: str) -> str:
    """Ingress and supplier prefix that forwarding along nh delivers past the access lists."""
    return f"""
{name}r(src, k, home, cur) AS (
  SELECT n_nationkey, s_suppkey, s_nationkey, n_nationkey FROM nation CROSS JOIN supplier UNION
  SELECT r.src, r.k, r.home, h.nh FROM {name}r r JOIN {nh} h ON h.s = r.cur AND h.t = r.home WHERE (r.k + r.cur + 2 * h.nh) % 11 <> 0),
{name} AS (SELECT CAST(src AS BIGINT) AS src, CAST(167772160 + 256 * k AS BIGINT) AS lo, CAST(home AS BIGINT) AS dst FROM {name}r WHERE cur = home AND src <> home)"""


CUT_LINKS = "cut AS MATERIALIZED (SELECT * FROM links WHERE NOT (u IN (6, 7) AND v IN (6, 7)))"

SCENARIOS = """
scen AS MATERIALIZED (SELECT row_number() OVER (ORDER BY u, v) AS scenario, u AS a, v AS b FROM links WHERE u < v),
sl AS MATERIALIZED (SELECT scenario, u, v, cost FROM links, (SELECT scenario, a, b FROM scen UNION ALL SELECT 0, -1, -1)
  WHERE NOT (u = a AND v = b OR u = b AND v = a)),
sdr(scenario, s, t, c) AS (
  SELECT DISTINCT scenario, u, u, CAST(0 AS BIGINT) FROM sl UNION
  SELECT d.scenario, d.s, l.v, CAST(d.c + l.cost AS BIGINT) FROM sdr d JOIN sl l ON l.scenario = d.scenario AND d.t = l.u WHERE d.c + l.cost <= {bound}),
sd AS MATERIALIZED (SELECT scenario, s, t, min(c) AS c FROM sdr GROUP BY ALL),
snh AS MATERIALIZED (
  SELECT d.scenario, d.s, d.t, min(l.v) AS nh FROM sd d JOIN sl l ON l.scenario = d.scenario AND l.u = d.s JOIN sd e ON e.scenario = d.scenario AND e.s = l.v AND e.t = d.t
  WHERE d.s <> d.t AND l.cost + e.c = d.c GROUP BY ALL)"""

SCENARIO_REACH = """
rr(scenario, src, k, home, cur) AS (
  SELECT scenario, n_nationkey, s_suppkey, s_nationkey, n_nationkey FROM nation CROSS JOIN supplier CROSS JOIN (SELECT scenario FROM scen UNION ALL SELECT 0) UNION
  SELECT r.scenario, r.src, r.k, r.home, h.nh FROM rr r JOIN snh h ON h.scenario = r.scenario AND h.s = r.cur AND h.t = r.home WHERE (r.k + r.cur + 2 * h.nh) % 11 <> 0),
ok AS MATERIALIZED (SELECT scenario, src, k FROM rr WHERE cur = home AND src <> home)"""

N2 = """
pod AS (SELECT p.i AS pod, a.i AS i, b.i AS j FROM range(4) p(i), range(2) a(i), range(2) b(i)),
und AS (SELECT i * 2 + j AS a, 4 + pod * 2 + i AS b FROM pod UNION SELECT 4 + pod * 2 + i, 12 + pod * 2 + j FROM pod),
links AS MATERIALIZED (
  SELECT u, v, 1 AS cost, row_number() OVER (PARTITION BY u ORDER BY v) AS pu FROM (SELECT a AS u, b AS v FROM und UNION ALL SELECT b, a FROM und)),
org AS (SELECT c_custkey % 8 + 12 AS home, 184549376 + 256 * c_custkey AS lo FROM customer)"""


def _bgp_fib(name: str, dist: str, links: str, org: str = "org", all_hops: bool = False) -> str:
    pick = "l.pu" if all_hops else "arg_min(l.pu, l.v)"
    group = "" if all_hops else "GROUP BY 1, 2"
    return f"""
{name} AS (
  SELECT d.s AS node, o.lo, 24 AS plen, {pick} AS port FROM {org} o JOIN {dist} d ON d.t = o.home AND d.s <> o.home
  JOIN {links} l ON l.u = d.s JOIN {dist} e ON e.s = l.v AND e.t = o.home WHERE e.c + 1 = d.c {group}
  UNION ALL SELECT home, lo, 24, 100 FROM {org})"""


def _n2_tables(links: str, after_org: str = "SELECT * FROM org", all_hops=(False, False), cables: str = "", extra: str = "") -> str:
    """fa and fb, the rules before and after (of a session graph l2 and origins o2); extra: more rules of fb; wires: what forwarding uses."""
    fa, fb = _bgp_fib("fa", "d", "links", "org", all_hops[0]), _bgp_fib("fb0", "e", "l2", "o2", all_hops[1])
    wires = cables or "SELECT u, v, pu FROM links"
    return f"""WITH RECURSIVE {N2}, l2 AS MATERIALIZED ({links}), o2 AS ({after_org}),
{_dist('d', 'links', 12)}, {_dist('e', 'l2', 12)}, {fa}, {fb}, fb AS (SELECT node, lo, plen, port FROM fb0 {extra}), wa AS (SELECT u, v, pu FROM links UNION {wires}), wb AS (SELECT u, v, pu FROM l2 UNION {wires})"""


def _n2_fib(tables: str) -> str:
    return f"{tables} {_minus('fa', 'fb', FIB_COLS)}"


#: at the first address of a prefix, the longest rule counts
LONGEST = """la AS (SELECT * FROM (SELECT *, max(plen) OVER (PARTITION BY node, lo) AS m FROM fa) WHERE plen = m), lb AS (SELECT * FROM (SELECT *, max(plen) OVER (PARTITION BY node, lo) AS m FROM fb) WHERE plen = m)"""


def _n2_edges(tables: str) -> str:
    """Edges that the rules of a prefix make over the wires, before and after."""
    return f"""{tables},
{LONGEST},
ea AS (SELECT DISTINCT lo, u, v FROM la JOIN wa ON u = node AND pu = port), eb AS (SELECT DISTINCT lo, u, v FROM lb JOIN wb ON u = node AND pu = port)
{_minus('ea', 'eb', 'CAST(lo AS BIGINT) AS lo, CAST(u AS BIGINT) AS u, CAST(v AS BIGINT) AS v')}"""


def _n2_reach(tables: str) -> str:
    """Pairs of edge switches that the rules of a prefix lead from one to the other's own port, before and after."""
    one = """
r{x}(lo, src, cur) AS (
  SELECT DISTINCT f.lo, e.u, e.u FROM l{x} f, (SELECT DISTINCT u FROM links WHERE u >= 12) e UNION
  SELECT r.lo, r.src, w.v FROM r{x} r JOIN l{x} f ON f.node = r.cur AND f.lo = r.lo JOIN w{x} w ON w.u = f.node AND w.pu = f.port),
p{x} AS (SELECT DISTINCT r.lo, r.src, r.cur AS dst FROM r{x} r JOIN l{x} f ON f.node = r.cur AND f.lo = r.lo WHERE f.port = 100 AND r.src <> r.cur)"""
    return f"{tables}, {LONGEST}, {one.format(x='a')}, {one.format(x='b')} {_minus('pa', 'pb', 'CAST(src AS BIGINT) AS src, CAST(dst AS BIGINT) AS dst, CAST(lo AS BIGINT) AS lo')}"


def _n2_changes() -> dict[str, str]:
    """Tables before and after each of the ten changes."""
    down = "SELECT * FROM links WHERE NOT (u IN (0, 4) AND v IN (0, 4))"
    same, customer = "SELECT * FROM links", 184549376
    out = {
        "network_add": _n2_tables(same, f"SELECT * FROM org UNION ALL SELECT 13, {customer - 256}"),
        "network_del": _n2_tables(same, f"SELECT * FROM org WHERE lo <> {customer + 256}"),
        "neighbor_del": _n2_tables("SELECT * FROM links WHERE NOT (u IN (4, 12) AND v IN (4, 12))"),
        "neighbor_add": _n2_tables(f"{same} UNION ALL SELECT 4, 18, 1, 50 UNION ALL SELECT 18, 4, 1, 50"),
        "multipath": _n2_tables(same, all_hops=(False, True)),
        "static_route": _n2_tables(same, "SELECT * FROM org UNION ALL SELECT 12, 201326592"),
    }
    # a failed link is no wire any more
    out["interface_down"] = _n2_tables(down, cables="SELECT u, v, pu FROM links WHERE false")
    out["interface_up"] = out["interface_down"].replace("fa AS (", "fx AS (").replace("fb AS (SELECT node", "fa AS (SELECT node").replace("fx AS (", "fb AS (").replace("wa AS (", "wx AS (").replace("wb AS (", "wa AS (").replace("wx AS (", "wb AS (")
    # the summary's rules are those of a prefix of switch 4, at port 0 there
    summary = "UNION ALL SELECT s, 184549376, 16, (SELECT arg_min(l.pu, l.v) FROM links l JOIN e x ON x.s = l.v AND x.t = 4 WHERE l.u = e.s AND x.c + 1 = e.c) FROM e WHERE t = 4 AND s <> 4 UNION ALL SELECT 4, 184549376, 16, 0"
    out["aggregation"] = _n2_tables(same, extra=summary)
    pref = _n2_tables(same)
    out["local_pref"] = pref.replace("fb AS (SELECT node, lo, plen, port FROM fb0 )", "fb AS (SELECT node, lo, plen, CASE WHEN node = 12 AND port < 100 THEN (SELECT pu FROM links WHERE u = 12 AND v = 5) ELSE port END AS port FROM fb0)")
    return out


N4 = """
log AS (
  SELECT s_nationkey AS node, CASE WHEN l_linenumber = 7 THEN x - x % 4096 ELSE x - x % 256 END AS lo, CASE WHEN l_linenumber = 7 THEN 20 ELSE 24 END AS plen,
         1 + (l_linenumber + l_suppkey) % 4 AS port, l_returnflag = 'R' AS absent, l_linestatus = 'F' AS acl, l_shipdate AS ts, l_orderkey, l_linenumber
  FROM (SELECT *, 201326592 + (l_partkey // 4) * 256 AS x FROM lineitem) JOIN supplier ON l_suppkey = s_suppkey)"""


def _at(name: str, cut: str) -> str:
    return f"""
{name} AS (
  SELECT node, lo, plen, port FROM (
    SELECT *, row_number() OVER (PARTITION BY node, lo, plen ORDER BY ts DESC, l_orderkey DESC, l_linenumber DESC) AS r FROM log WHERE ts < TIMESTAMP '{cut}')
  WHERE r = 1 AND NOT absent)"""


N4_PAIR = f"WITH {N4}, {_at('fa', W.CUT)}, {_at('fb', W.LATER)}"
ATOMS = """
cut AS (SELECT DISTINCT lo FROM (SELECT lo FROM fa UNION ALL SELECT lo + (1::BIGINT << (32 - plen)) FROM fa UNION ALL SELECT 0) WHERE lo < 4294967296),
atom AS (SELECT lo, coalesce(lead(lo) OVER (ORDER BY lo), 4294967296) - 1 AS hi FROM cut)"""
CLASSES = """
m AS (SELECT a.lo, f.node, arg_max(f.port, f.plen) AS port FROM {atoms} a JOIN {fib} f ON f.lo = CASE WHEN f.plen = 24 THEN a.lo - a.lo % 256 ELSE a.lo - a.lo % 4096 END GROUP BY 1, 2),
sig AS (SELECT a.lo, coalesce(string_agg(m.node || ':' || m.port, ',' ORDER BY m.node), '') AS s FROM {atoms} a LEFT JOIN m ON m.lo = a.lo GROUP BY 1)
SELECT count(*) AS atoms, count(DISTINCT s) AS ecs FROM sig"""

CAND = """
SELECT o_custkey % 97 AS node, o_orderkey % 512 AS prefix, 100 + CAST(substr(o_orderpriority, 1, 1) AS INT) % 2 * 50 AS lp, 1 + o_orderkey % 5 AS path_len,
       o_custkey % 3 AS med, o_custkey AS router_id, o_orderkey AS neighbor FROM orders"""
CAND_COLS = "CAST(node AS BIGINT) AS node, CAST(prefix AS BIGINT) AS prefix, CAST(lp AS BIGINT) AS lp, CAST(path_len AS BIGINT) AS path_len, CAST(med AS BIGINT) AS med, CAST(router_id AS BIGINT) AS router_id, CAST(neighbor AS BIGINT) AS neighbor"
BEST = f"""SELECT {CAND_COLS} FROM (SELECT *, row_number() OVER (PARTITION BY node, prefix ORDER BY lp DESC, path_len, med, router_id, neighbor) AS r FROM ({CAND})) WHERE r = 1"""

LOAD = """
pw(src, lo, home, cur, p) AS (
  SELECT s, lo, home, s, CAST(s AS VARCHAR) FROM (SELECT DISTINCT s FROM {d} WHERE s >= 12), org WHERE s <> home UNION
  SELECT w.src, w.lo, w.home, l.v, w.p || '-' || l.v FROM pw w JOIN {l} l ON l.u = w.cur JOIN {d} a ON a.s = w.cur AND a.t = w.home JOIN {d} b ON b.s = l.v AND b.t = w.home
  WHERE w.cur <> w.home AND b.c + 1 = a.c),
{name} AS (SELECT src, home AS dst, lo, 24 AS plen, count(*) AS n FROM pw WHERE cur = home GROUP BY 1, 2, 3)"""
LB_COLS = "CAST(src AS BIGINT) AS src, CAST(dst AS BIGINT) AS dst, CAST(lo AS BIGINT) AS lo, CAST(plen AS BIGINT) AS plen, CAST(n AS BIGINT) AS n"


def oracle_sql() -> dict[str, str]:
    q: dict[str, str] = {}
    b = lambda *v: "(" + ", ".join(f"CAST({x} AS BIGINT)" for x in v) + ")"
    a, c = 16843008, 16843264
    q["f0_fib_delta"] = "SELECT * FROM (VALUES " + ", ".join(b(n, lo, 24, p, s) for lo in (a, c) for n, p, s in ((3, 1, -1), (3, 2, 1), (2, 2, -1), (2, 3, 1))) + ") t(node, lo, plen, port, diff)"
    q["f0_edge_delta"] = "SELECT * FROM (VALUES " + ", ".join(b(a, *x) for x in ((3, 5, -1), (3, 4, 1), (2, 3, -1), (2, 4, 1))) + ") t(ec, u, v, diff)"
    q["f0_reach_delta"] = "SELECT * FROM (VALUES " + ", ".join(b(1, 5, lo, lo + 255, -1) for lo in (a, c)) + ") t(src, dst, lo, hi, diff)"
    # before, A1 and B1 reach the /24s through C; the /16 goes A-C-D-E and B-D-E; afterwards A1 is cut off and B1 goes through D
    q["f0_waypoint_delta"] = "SELECT * FROM (VALUES " + ", ".join(b(s, 5, lo, lo + 255, -1) for s in (1, 2) for lo in (a, c)) + ") t(src, dst, lo, hi, diff)"

    dist = f"WITH RECURSIVE {N1}, {_dist('d', 'links')} SELECT CAST(s AS BIGINT) AS src, CAST(t AS BIGINT) AS dst, c AS dist FROM d"
    q["n1_igp_distance"] = q["n1_igp_distance_rounds"] = dist
    base = f"WITH RECURSIVE {N1}, {_dist('d', 'links')}, {_nh('nh', 'links', 'd')}"
    q["n1_igp_fib"] = f"{base}, {_fib('fa', 'nh')} SELECT {FIB_COLS} FROM fa"
    q["n1_link_down_fib_delta"] = f"{base}, {CUT_LINKS}, {_dist('e', 'cut')}, {_nh('nh2', 'cut', 'e')}, {_fib('fa', 'nh')}, {_fib('fb', 'nh2')} {_minus('fa', 'fb', FIB_COLS)}"
    dear = "cut AS MATERIALIZED (SELECT u, v, pu, CASE WHEN u IN (0, 5) AND v IN (0, 5) THEN cost + 10 ELSE cost END AS cost FROM links)"
    q["n1_cost_change_fib_delta"] = f"{base}, {dear}, {_dist('e', 'cut')}, {_nh('nh2', 'cut', 'e')}, {_fib('fa', 'nh')}, {_fib('fb', 'nh2')} {_minus('fa', 'fb', FIB_COLS)}"
    q["n1_all_pairs_reach"] = f"{base}, {_reach('ra', 'nh')} SELECT src, lo FROM ra"
    q["n1_reach_delta"] = f"{base}, {CUT_LINKS}, {_dist('e', 'cut')}, {_nh('nh2', 'cut', 'e')}, {_reach('ra', 'nh')}, {_reach('rb', 'nh2')} {_minus('ra', 'rb', 'src, dst, lo')}"
    scen = f"WITH RECURSIVE {N1}, {SCENARIOS.format(bound=45)}"
    q["n1_reach_survives_single_failure"] = f"{scen}, {SCENARIO_REACH} SELECT CAST(src AS BIGINT) AS src, CAST(167772160 + 256 * k AS BIGINT) AS lo FROM ok GROUP BY src, k HAVING count(*) = (SELECT count(*) + 1 FROM scen)"
    q["n1_lost_by_failure"] = f"{scen}, {SCENARIO_REACH} SELECT s.scenario, count(*) AS lost FROM scen s, (SELECT src, k FROM ok WHERE scenario = 0) o WHERE NOT EXISTS (SELECT 1 FROM ok x WHERE x.scenario = s.scenario AND x.src = o.src AND x.k = o.k) GROUP BY 1"
    walk = """
pth(scenario, s, t, cur, p) AS (
  SELECT scenario, s, t, s, CAST(s AS VARCHAR) FROM snh UNION
  SELECT w.scenario, w.s, w.t, h.nh, w.p || '-' || h.nh FROM pth w JOIN snh h ON h.scenario = w.scenario AND h.s = w.cur AND h.t = w.t),
whole AS MATERIALIZED (SELECT scenario, s, t, p FROM pth WHERE cur = t)"""
    q["n1_pairs_moved_by_failure"] = (
        f"{scen}, {walk} SELECT x.scenario, count(*) FILTER (WHERE y.p IS NULL OR y.p <> o.p) AS moved, count(*) FILTER (WHERE e.c IS NULL OR e.c <> f.c) AS costlier FROM scen x CROSS JOIN (SELECT * FROM whole WHERE scenario = 0) o "
        "LEFT JOIN whole y ON y.scenario = x.scenario AND y.s = o.s AND y.t = o.t JOIN sd f ON f.scenario = 0 AND f.s = o.s AND f.t = o.t LEFT JOIN sd e ON e.scenario = x.scenario AND e.s = o.s AND e.t = o.t GROUP BY 1"
    )
    # one best path each: the number of paths is 1 or 0, so it changes where reachability goes
    q["n1_balance_moved_by_failure"] = q["n1_lost_by_failure"].replace(") o WHERE NOT EXISTS", ") o WHERE NOT EXISTS").replace("count(*) AS lost", "count(*) AS moved")
    via = """
rv(scenario, src, k, home, cur, via) AS (
  SELECT scenario, n_nationkey, s_suppkey, s_nationkey, n_nationkey, n_nationkey = 7 FROM nation CROSS JOIN supplier CROSS JOIN (SELECT scenario FROM scen UNION ALL SELECT 0) UNION
  SELECT r.scenario, r.src, r.k, r.home, h.nh, r.via OR h.nh = 7 FROM rv r JOIN snh h ON h.scenario = r.scenario AND h.s = r.cur AND h.t = r.home WHERE (r.k + r.cur + 2 * h.nh) % 11 <> 0),
okv AS MATERIALIZED (SELECT scenario, src, k FROM rv WHERE cur = home AND src <> home AND via)"""
    q["n1_waypoint_survives"] = f"{scen}, {via} SELECT CAST(src AS BIGINT) AS src, CAST(167772160 + 256 * k AS BIGINT) AS lo FROM okv GROUP BY src, k HAVING count(*) = (SELECT count(*) + 1 FROM scen)"
    lists = """
ns AS (SELECT count(*) AS s FROM supplier),
rule AS (SELECT u, v, j, 167772160 + 256 * ((37 * u + 11 * v + 53 * j) % s) AS a, 167772160 + 256 * ((37 * u + 11 * v + 53 * j) % s) + 256 * (1 + (7 * j + u) % 40) - 65 AS b, (u + v + j) % 3 = 0 AS permit FROM links, range(6) r(j), ns),
stop AS MATERIALIZED (SELECT s_suppkey AS k, u, v, arg_min(permit, j) AS permit, arg_min(CASE WHEN j = 0 THEN NOT permit ELSE permit END, j) AS turned FROM rule JOIN supplier ON 167772160 + 256 * s_suppkey BETWEEN a AND b GROUP BY 1, 2, 3)"""

    def listed(name: str, column: str) -> str:
        return f"""
{name}r(src, k, home, cur) AS (
  SELECT n_nationkey, s_suppkey, s_nationkey, n_nationkey FROM nation CROSS JOIN supplier UNION
  SELECT r.src, r.k, r.home, h.nh FROM {name}r r JOIN nh h ON h.s = r.cur AND h.t = r.home LEFT JOIN stop x ON x.k = r.k AND x.u = r.cur AND x.v = h.nh WHERE coalesce(x.{column}, true)),
{name} AS (SELECT CAST(src AS BIGINT) AS src, CAST(home AS BIGINT) AS dst, CAST(167772160 + 256 * k AS BIGINT) AS lo FROM {name}r WHERE cur = home AND src <> home)"""

    q["n1_acl_reach"] = f"{base}, {lists}, {listed('ra', 'permit')} SELECT src, dst, lo FROM ra"
    q["n1_acl_reach_delta"] = f"{base}, {lists}, {listed('ra', 'permit')}, {listed('rb', 'turned')} {_minus('ra', 'rb', 'src, dst, lo')}"
    q["_old_moved"] = f"{scen} SELECT s.scenario, count(*) FILTER (WHERE x.c IS NULL OR x.c <> o.c) AS moved FROM scen s CROSS JOIN (SELECT * FROM sd WHERE scenario = 0) o LEFT JOIN sd x ON x.scenario = s.scenario AND x.s = o.s AND x.t = o.t GROUP BY 1"

    del q["_old_moved"]
    n2 = f"WITH RECURSIVE {N2}, {_dist('d', 'links', 12)}"
    q["n2_bgp_best_path_len"] = f"{n2} SELECT CAST(s AS BIGINT) AS node, CAST(lo AS BIGINT) AS lo, c AS hops FROM d JOIN org ON t = home"
    q["n2_bgp_fib"] = f"{n2}, {_bgp_fib('fa', 'd', 'links')} SELECT {FIB_COLS} FROM fa"
    q["n2_multipath_fib"] = f"{n2}, {_bgp_fib('fa', 'd', 'links', all_hops=True)} SELECT {FIB_COLS} FROM fa"
    down = "SELECT * FROM links WHERE NOT (u IN (0, 4) AND v IN (0, 4))"
    for kind, tables in _n2_changes().items():
        q[f"n2_{kind}_fib_delta"], q[f"n2_{kind}_edge_delta"], q[f"n2_{kind}_reach_delta"] = _n2_fib(tables), _n2_edges(tables), _n2_reach(tables)
    q["n6_external_fib"] = f"""{n2},
ext AS (SELECT o_custkey % 8 + 12 AS home, 218103808 + 256 * (o_orderkey % 65536) AS lo, min(CASE WHEN o_orderstatus = 'P' THEN CAST(substr(o_orderpriority, 1, 1) AS BIGINT) ELSE 0 END) AS med FROM orders WHERE o_orderstatus <> 'F' GROUP BY 1, 2),
bl AS MATERIALIZED (SELECT d.s, x.lo, min(100 * d.c + x.med) AS w FROM ext x JOIN d ON d.t = x.home GROUP BY 1, 2),
fa AS (SELECT b.s AS node, b.lo, 24 AS plen, CASE WHEN b.w < 100 THEN 200 ELSE (SELECT arg_min(l.pu, l.v) FROM links l JOIN bl y ON y.s = l.v AND y.lo = b.lo WHERE l.u = b.s AND y.w + 100 = b.w) END AS port FROM bl b)
SELECT {FIB_COLS} FROM fa"""
    q["n2_load_balance"] = f"{n2}, {LOAD.format(d='d', l='links', name='lb')} SELECT {LB_COLS} FROM lb"
    q["n2_load_balance_delta"] = (
        f"{n2}, cut AS MATERIALIZED ({down}), {_dist('e', 'cut', 12)}, {LOAD.format(d='d', l='links', name='lb')}, {LOAD.replace('pw', 'pv').format(d='e', l='cut', name='lc')} {_minus('lb', 'lc', LB_COLS)}"
    )
    q["n2_survives_single_failure"] = f"WITH {N2} SELECT CAST(u AS BIGINT) AS src, CAST(lo AS BIGINT) AS lo FROM (SELECT DISTINCT u FROM links), org WHERE u <> home"
    n3 = """
WITH RECURSIVE r1 AS (SELECT s_suppkey AS s FROM supplier JOIN nation ON s_nationkey = n_nationkey WHERE n_regionkey = {r}),
chain AS (SELECT s AS a, lead(s) OVER (ORDER BY s) AS b FROM r1),
li AS (SELECT DISTINCT l_orderkey AS o, l_suppkey AS s FROM lineitem WHERE l_suppkey IN (SELECT s FROM r1)),
top AS (SELECT x.s AS a, y.s AS b FROM li x JOIN li y ON x.o = y.o AND x.s < y.s GROUP BY 1, 2 ORDER BY count(*) DESC, 1, 2 LIMIT (SELECT count(*) // 2 FROM r1)),
und AS MATERIALIZED (SELECT a, b FROM chain WHERE b IS NOT NULL UNION SELECT a, b FROM top),
dir AS MATERIALIZED (SELECT e.a AS fa, e.b AS fb, x.u, x.v FROM und e, (SELECT a AS u, b AS v FROM und UNION ALL SELECT b, a FROM und) x WHERE NOT (x.u = e.a AND x.v = e.b OR x.u = e.b AND x.v = e.a)),
r(fa, fb, s, t) AS (SELECT und.a, und.b, r1.s, r1.s FROM und, r1 UNION SELECT r.fa, r.fb, r.s, d.v FROM r JOIN dir d ON d.fa = r.fa AND d.fb = r.fb AND d.u = r.t)
SELECT CAST({r} AS BIGINT) AS region, CAST(s AS BIGINT) AS src, CAST(t AS BIGINT) AS dst FROM r WHERE s <> t GROUP BY 2, 3 HAVING count(*) = (SELECT count(*) FROM und)"""
    q["n3_reach_survives_single_failure"] = " UNION ALL ".join(f"SELECT * FROM ({n3.format(r=r)})" for r in range(3))

    q["n4_fib_snapshot"] = f"WITH {N4}, {_at('fa', W.CUT)} SELECT {FIB_COLS} FROM fa"
    q["n4_fib_delta"] = f"{N4_PAIR} {_minus('fa', 'fb', FIB_COLS)}"
    q["n4_paired_updates"] = f"{N4_PAIR} SELECT CAST(fa.node AS BIGINT) AS node, CAST(fa.lo AS BIGINT) AS lo, CAST(fa.plen AS BIGINT) AS plen, CAST(fa.port AS BIGINT) AS old_port, CAST(fb.port AS BIGINT) AS new_port FROM fa JOIN fb ON fa.node = fb.node AND fa.lo = fb.lo AND fa.plen = fb.plen WHERE fa.port <> fb.port"
    q["n4_batched_triples"] = f"{N4_PAIR} SELECT CAST(coalesce(fa.node, fb.node) AS BIGINT) AS node, CAST(coalesce(fa.port, 0) AS BIGINT) AS old_port, CAST(coalesce(fb.port, 0) AS BIGINT) AS new_port, count(*) AS prefixes FROM fa FULL JOIN fb ON fa.node = fb.node AND fa.lo = fb.lo AND fa.plen = fb.plen WHERE fa.port IS DISTINCT FROM fb.port GROUP BY 1, 2, 3"
    # by /24 cells: a /20 has sixteen; ranges of equal triples run together again
    q["n4_rule_effects"] = f"""{N4_PAIR},
t AS (SELECT coalesce(fa.node, fb.node) AS node, coalesce(fa.lo, fb.lo) AS lo, coalesce(fa.plen, fb.plen) AS plen FROM fa FULL JOIN fb ON fa.node = fb.node AND fa.lo = fb.lo AND fa.plen = fb.plen WHERE fa.port IS DISTINCT FROM fb.port),
cell AS (SELECT DISTINCT node, lo + 256 * i AS c FROM t, range(16) r(i) WHERE i = 0 OR plen = 20),
p AS (SELECT node, c, coalesce(a24.port, a20.port, 0) AS old_port, coalesce(b24.port, b20.port, 0) AS new_port FROM cell
  LEFT JOIN fa a24 ON a24.node = cell.node AND a24.plen = 24 AND a24.lo = c LEFT JOIN fa a20 ON a20.node = cell.node AND a20.plen = 20 AND a20.lo = c - c % 4096
  LEFT JOIN fb b24 ON b24.node = cell.node AND b24.plen = 24 AND b24.lo = c LEFT JOIN fb b20 ON b20.node = cell.node AND b20.plen = 20 AND b20.lo = c - c % 4096),
g AS (SELECT *, c - 256 * row_number() OVER (PARTITION BY node, old_port, new_port ORDER BY c) AS run FROM (SELECT cell_node AS node, c, old_port, new_port FROM (SELECT node AS cell_node, c, old_port, new_port FROM p)) WHERE old_port <> new_port)
SELECT CAST(node AS BIGINT) AS node, CAST(old_port AS BIGINT) AS old_port, CAST(new_port AS BIGINT) AS new_port, CAST(min(c) AS BIGINT) AS lo, CAST(max(c) + 255 AS BIGINT) AS hi FROM g GROUP BY node, old_port, new_port, run"""
    q["n4_rule_effects"] = q["n4_rule_effects"].replace("SELECT node, c, coalesce(a24", "SELECT cell.node, c, coalesce(a24")
    q["n4_atoms"] = f"WITH {N4}, {_at('fa', W.CUT)}, {ATOMS} SELECT CAST(lo AS BIGINT) AS lo, CAST(hi AS BIGINT) AS hi FROM atom"
    q["n4_ec_count"] = f"WITH {N4}, {_at('fa', W.CUT)}, {ATOMS}, {CLASSES.format(atoms='atom', fib='fa')}"
    cut_b = ATOMS.replace("FROM fa", "FROM fb")
    parts = CLASSES.format(atoms="atom", fib="fb").split("SELECT count(*) AS atoms")[0]
    runs = """,
one AS (SELECT a.lo, a.hi, s, CASE WHEN s IS DISTINCT FROM lag(s) OVER (ORDER BY a.lo) THEN 1 ELSE 0 END AS f FROM atom a JOIN sig USING (lo)),
run AS (SELECT min(lo) AS lo, max(hi) AS hi, s FROM (SELECT *, sum(f) OVER (ORDER BY lo ROWS UNBOUNDED PRECEDING) AS g FROM one) GROUP BY g, s)"""
    q["n4_ec_update"] = f"{N4_PAIR}, {cut_b}, {parts}{runs} SELECT count(*) AS intervals, count(DISTINCT s) AS ecs FROM run"
    q["n4_class_partition"] = f"{N4_PAIR}, {cut_b}, {parts}{runs} SELECT CAST(lo AS BIGINT) AS lo, CAST(hi AS BIGINT) AS hi, CAST(min(lo) OVER (PARTITION BY s) AS BIGINT) AS least FROM run"
    q["n4_transfer_sizes"] = f"SELECT node, old_port, new_port, CAST(sum(hi - lo + 1) AS BIGINT) AS addresses FROM ({q['n4_rule_effects']}) GROUP BY 1, 2, 3"
    points = "pt AS (SELECT p_partkey, n_nationkey AS node, 201326592 + (p_partkey // 4) * 256 + 1 AS addr FROM part CROSS JOIN nation)"
    q["n4_lpm_lookup"] = f"WITH {N4}, {_at('fa', W.CUT)}, {points} SELECT CAST(pt.node AS BIGINT) AS node, p_partkey, CAST(coalesce(a.plen, b.plen, 0) AS BIGINT) AS plen, CAST(coalesce(a.port, b.port, 0) AS BIGINT) AS port FROM pt LEFT JOIN fa a ON a.node = pt.node AND a.plen = 24 AND a.lo = addr - addr % 256 LEFT JOIN fa b ON b.node = pt.node AND b.plen = 20 AND b.lo = addr - addr % 4096"
    q["n4_acl_first_match"] = f"WITH {N4}, r AS (SELECT node, row_number() OVER (PARTITION BY node ORDER BY ts, l_orderkey, l_linenumber) AS seq, lo, plen, acl FROM log), {points} SELECT CAST(pt.node AS BIGINT) AS node, p_partkey, CAST(min(seq) AS BIGINT) AS seq, CAST(arg_min(CAST(acl AS INT), seq) AS BIGINT) AS permit FROM pt JOIN r ON r.node = pt.node AND r.lo = CASE WHEN r.plen = 24 THEN addr - addr % 256 ELSE addr - addr % 4096 END GROUP BY 1, 2"

    ev = "(SELECT *, CAST(json_extract(props, '$.k') AS INT) AS k FROM events)"
    q["n5_hourly_churn"] = f"SELECT strftime(date_trunc('hour', ts), '%Y-%m-%d %H') AS hour, count(*) FILTER (WHERE event_type IN ('click', 'error', 'purchase') AND k < 2) AS n, count(*) FILTER (WHERE event_type = 'signup' AND k = 0) AS edits FROM {ev} GROUP BY 1"
    q["n5_churn_shares"] = f"SELECT count(*) AS hours, count(*) FILTER (WHERE edits = 0) AS kept, count(*) FILTER (WHERE edits = 0 AND n >= 1) AS ge1, count(*) FILTER (WHERE edits = 0 AND n > 10) AS gt10 FROM ({q['n5_hourly_churn']})"
    q["n5_failure_median"] = "SELECT count(*) AS links, CAST(median(n) AS DOUBLE) AS median FROM (SELECT user_id % 50 AS link, count(*) AS n FROM events WHERE event_type = 'error' GROUP BY 1)"
    q["n5_sessions"] = "WITH e AS (SELECT user_id, epoch_us(ts) AS t FROM events WHERE event_type = 'error'), m AS (SELECT *, CASE WHEN t - lag(t) OVER w >= 1800000000 OR lag(t) OVER w IS NULL THEN 1 ELSE 0 END AS f FROM e WINDOW w AS (PARTITION BY user_id ORDER BY t)), g AS (SELECT *, sum(f) OVER (PARTITION BY user_id ORDER BY t ROWS UNBOUNDED PRECEDING) AS s FROM m) SELECT user_id, min(t) AS start_us, max(t) AS last_us, count(*) AS n FROM g GROUP BY user_id, s"
    q["n5_asof_cost"] = "SELECT a.event_id, coalesce(b.event_id, -1) AS purchase_id FROM (SELECT * FROM events WHERE event_type = 'error') a ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'purchase') b ON a.user_id = b.user_id AND a.ts >= b.ts"
    q["n6_external_routes"] = "SELECT o_custkey AS peer, 218103808 + 256 * (o_orderkey % 65536) AS lo, CASE WHEN o_orderstatus = 'P' THEN CAST(substr(o_orderpriority, 1, 1) AS BIGINT) ELSE 0 END AS med, o_orderkey AS route FROM orders WHERE o_orderstatus <> 'F'"
    q["select_best"] = q["select_best_cascade"] = BEST
    q["select_multipath"] = f"SELECT {CAND_COLS} FROM (SELECT *, dense_rank() OVER (PARTITION BY node, prefix ORDER BY lp DESC, path_len, med) AS dr, row_number() OVER (PARTITION BY node, prefix ORDER BY lp DESC, path_len, med, router_id, neighbor) AS r FROM ({CAND})) WHERE dr = 1 AND r <= 4"
    q["n7_line_changes"] = """
WITH l AS (SELECT conv_id, turn, unnest(string_split(text, chr(10))) AS line FROM conversations),
c AS (SELECT conv_id, turn, line, count(*) AS n FROM l WHERE trim(line) <> '' GROUP BY ALL),
t AS (SELECT DISTINCT conv_id, turn FROM conversations),
p AS (SELECT a.conv_id, a.turn FROM t a JOIN t b ON a.conv_id = b.conv_id AND b.turn = a.turn - 1),
x AS (SELECT p.conv_id, p.turn, c.line, c.n FROM p JOIN c ON c.conv_id = p.conv_id AND c.turn = p.turn UNION ALL SELECT p.conv_id, p.turn, c.line, -c.n FROM p JOIN c ON c.conv_id = p.conv_id AND c.turn = p.turn - 1),
y AS (SELECT conv_id, turn, line, sum(n) AS n FROM x GROUP BY ALL)
SELECT conv_id, turn, CAST(sum(greatest(n, 0)) AS BIGINT) AS added, CAST(sum(greatest(-n, 0)) AS BIGINT) AS removed FROM y WHERE n <> 0 GROUP BY 1, 2"""
    q["w1_update_sizes"] = f"WITH {N4} SELECT strftime(ts, '%Y-%m') AS month, count(*) FILTER (WHERE NOT acl) AS fwd_rules, count(*) FILTER (WHERE acl) AS acl_rules, count(DISTINCT node) AS devices FROM log GROUP BY 1"
    q["w1_snapshot_changes"] = f"""WITH {N4},
lm AS (SELECT node, lo, plen, strftime(ts, '%Y-%m') AS month, arg_max(CASE WHEN absent THEN 0 ELSE port END, (ts, l_orderkey, l_linenumber)) AS now FROM log GROUP BY 1, 2, 3, 4),
x AS (SELECT *, coalesce(lag(now) OVER (PARTITION BY node, lo, plen ORDER BY month), 0) AS was FROM lm)
SELECT month, count(*) FILTER (WHERE was = 0) AS came, count(*) FILTER (WHERE now = 0) AS went, count(*) FILTER (WHERE now > 0 AND was > 0) AS replaced FROM x WHERE now <> was GROUP BY 1"""
    q["w1_change_shares"] = f"SELECT count(*) AS updates, CAST(sum(n) AS BIGINT) AS changed, count(*) FILTER (WHERE n < 100) AS lt100, count(*) FILTER (WHERE n < 600) AS lt600 FROM (SELECT came + went + replaced AS n FROM ({q['w1_snapshot_changes']}))"
    q["w1_update_cube"] = f"WITH {N4} SELECT CAST(node % 5 AS VARCHAR) AS region, CASE WHEN acl THEN 'acl' ELSE 'fwd' END AS kind, count(*) AS rules FROM log GROUP BY CUBE (1, 2)"
    w8 = f"""
e AS (SELECT event_id, event_type, k, ntile(67) OVER (ORDER BY event_id) AS step, event_id % 50 AS link FROM {ev}),
g AS (SELECT s.step, l.link FROM range(1, 68) s(step), range(50) l(link)),
snap AS (SELECT g.step, g.link,
  coalesce((SELECT arg_max(CASE WHEN event_type = 'error' THEN 1 ELSE 0 END, event_id) FROM e WHERE e.link = g.link AND e.step <= g.step AND (event_type = 'error' AND k < 25 OR event_type IN ('click', 'signup'))), 0) AS down,
  (SELECT arg_max(1 + k % 10, event_id) FROM e WHERE e.link = g.link AND e.step <= g.step AND event_type = 'purchase' AND k < 25) AS extra FROM g)"""
    q["w8_snapshots"] = f"WITH {w8} SELECT CAST(step AS INT) AS step, link, CAST(down AS INT) AS down, CAST(coalesce(extra, 0) AS INT) AS extra FROM snap"
    q["w8_update_sizes"] = f"WITH {w8}, x AS (SELECT *, lag(down) OVER w AS pd, lag(extra) OVER w AS pe FROM snap WINDOW w AS (PARTITION BY link ORDER BY step)) SELECT CAST(step AS BIGINT) AS step, count(*) FILTER (WHERE down <> pd) AS flips, count(*) FILTER (WHERE extra IS DISTINCT FROM pe) AS edits FROM x WHERE step > 1 GROUP BY 1"
    # the tables of all snapshots at once, then neighbours compared
    q["w8_trace"] = f"""WITH RECURSIVE {N1}, {w8},
num AS (SELECT row_number() OVER (ORDER BY u, v) - 1 AS link, u AS a, v AS b FROM links WHERE u < v),
sl AS MATERIALIZED (SELECT s.step, l.u, l.v, coalesce(s.extra, l.cost) AS cost, l.pu FROM links l JOIN num n ON n.a = least(l.u, l.v) AND n.b = greatest(l.u, l.v) JOIN snap s ON s.link = n.link WHERE s.down = 0),
tdr(step, s, t, c) AS (
  SELECT step, u, u, CAST(0 AS BIGINT) FROM range(1, 68) z(step), (SELECT DISTINCT u FROM links) UNION
  SELECT d.step, d.s, l.v, CAST(d.c + l.cost AS BIGINT) FROM tdr d JOIN sl l ON l.step = d.step AND d.t = l.u WHERE d.c + l.cost <= 90),
td AS MATERIALIZED (SELECT step, s, t, min(c) AS c FROM tdr GROUP BY ALL),
tnh AS MATERIALIZED (
  SELECT d.step, d.s, d.t, arg_min(l.pu, l.v) AS pu FROM td d JOIN sl l ON l.step = d.step AND l.u = d.s JOIN td e ON e.step = d.step AND e.s = l.v AND e.t = d.t
  WHERE d.s <> d.t AND l.cost + e.c = d.c GROUP BY ALL),
moved AS (SELECT coalesce(b.step, a.step + 1) AS step, coalesce(b.t, a.t) AS t, count(*) AS n FROM tnh a FULL JOIN tnh b ON b.step = a.step + 1 AND b.s = a.s AND b.t = a.t WHERE a.pu IS DISTINCT FROM b.pu GROUP BY 1, 2),
home AS (SELECT s_nationkey AS t, count(*) AS k FROM supplier GROUP BY 1)
SELECT z.step, CAST(coalesce(sum(m.n * h.k), 0) AS BIGINT) AS changed, CAST(coalesce(sum(h.k), 0) AS BIGINT) AS prefixes FROM range(2, 68) z(step) LEFT JOIN (moved m JOIN home h ON h.t = m.t) ON m.step = z.step GROUP BY 1"""
    q["n8_page_graph"] = "SELECT path, count(*) AS links, count(DISTINCT page_id) AS pages FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]+)\"', 1)) AS path FROM pages) GROUP BY 1"
    b2 = lambda how, *v: f"('{how}', " + ", ".join(f"CAST({x} AS BIGINT)" for x in v) + ")"
    # four single rules of two steps each; as a batch two first steps and one second
    q["f0_batch_counts"] = f"SELECT * FROM (VALUES {b2('single', 4, 4)}, {b2('batch', 2, 1)}) t(how, step1, step2)"
    return q
