"""Properties under failures: every single link, nodes, and sets of links.

What a failure does depends on a prefix's behaviour and on the access lists that speak of it: such a pair is one
unit, evaluated once in one task for all failures beside each other, each replayed from the trace without failure.
Prefixes only come back in by a join with their units.
"""

from __future__ import annotations

import json
from collections import defaultdict
from functools import lru_cache

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..operators.joins import salted_join
from ..state import staged
from . import routing

LOST = "unit bigint, scenario bigint, src bigint, value bigint, evaluated bigint"


def undirected(links: DataFrame) -> DataFrame:
    """(scenario, a, b) of each link, numbered by (a, b). The topology is the small side."""
    e = links.where("u < v").select(F.col("u").alias("a"), F.col("v").alias("b")).distinct()
    return e.withColumn("scenario", F.row_number().over(Window.orderBy("a", "b")).cast("bigint"))


def fail_links(links: DataFrame, failed: DataFrame) -> DataFrame:
    """links without the pairs failed(a, b)."""
    both = failed.select(F.col("a").alias("u"), F.col("b").alias("v")).unionByName(failed.select(F.col("b").alias("u"), F.col("a").alias("v")))
    return links.join(both.distinct(), ["u", "v"], "left_anti").select(*links.columns)


def fail_nodes(links: DataFrame, nodes: list[int]) -> DataFrame:
    return links.where(~F.col("u").isin(nodes) & ~F.col("v").isin(nodes))


def without(f: routing.Facts, a: int, b: int) -> routing.Facts:
    """Facts without the links between two nodes."""
    links = dict(f.links)
    for x, y in ((a, b), (b, a)):
        links[x] = [p for p in links.get(x, []) if p[0] != y]
    return routing.Facts(**{**f.__dict__, "links": links})


def delivers(best: dict, denied: set, node: int, avoid: int | None = None) -> bool:
    """Whether some best route of a node leads to the origin without a denied hop (and around a node)."""
    seen, todo = {node}, [node] if node != avoid else []
    while todo:
        n = todo.pop()
        for r in best.get(n, ()):
            nh = r[routing.NH]
            if nh == n:
                return True
            if (n, nh) not in denied and nh not in seen and nh != avoid:
                seen.add(nh)
                todo.append(nh)
    return False


def path_count(best: dict, denied: set, node: int) -> int:
    """Number of forwarding paths from a node to an origin."""

    @lru_cache(maxsize=None)
    def count(n: int) -> int:
        return sum(1 if r[routing.NH] == n else 0 if (n, r[routing.NH]) in denied else count(r[routing.NH]) for r in best.get(n, ()))

    return count(node)


def value_of(kind, best: dict, denied: set, node: int) -> int:
    """A property of a source: 0 where it doesn't hold. kind: 'reach', ('waypoint', node) for all paths, 'load_balance' for the number of paths."""
    if kind == "reach":
        return int(delivers(best, denied, node))
    if kind == "load_balance":
        return path_count(best, denied, node)
    return int(delivers(best, denied, node) and not delivers(best, denied, node, avoid=kind[1]))


def _units(origins: DataFrame, f: routing.Facts, denied: DataFrame | None) -> DataFrame:
    """(lo, plen, unit, beh, origin, deny): the prefixes with what stands for all that failures of links can do to them."""
    m = routing.behaviours(origins, f)
    if denied is None:
        return m.withColumn("deny", F.lit("[]")).withColumn("unit", F.col("beh"))
    d = denied.groupBy("lo", "plen").agg(F.to_json(F.array_sort(F.collect_set(F.array(F.col("node").cast("bigint"), F.col("port").cast("bigint"))))).alias("deny"))
    return m.join(d, ["lo", "plen"], "left").withColumn("deny", F.coalesce("deny", F.lit("[]"))).withColumn("unit", F.xxhash64("beh", "deny"))


def _scenarios(links: DataFrame, only: list[int] | None) -> dict:
    """(a, b) -> number of the failed link; the topology is the small side, behind a check of its size."""
    return {(r["a"], r["b"]): r["scenario"] for r in routing._shipped(undirected(links), "links") if only is None or r["scenario"] in only}


def values_by_link(origins: DataFrame, links: DataFrame, f: routing.Facts, denied: DataFrame | None = None, proto: str = "igp", incremental: bool = True, groups: int | None = None, kind="reach", only: list[int] | None = None, prune: bool = False) -> tuple[DataFrame, DataFrame]:
    """(unit, scenario, src, value, evaluated) and the members (lo, plen, unit): scenario 0 lists what holds without failure, the others what changes.

    denied(node, port, lo, plen): inbound access lists. incremental=False simulates each failure anew. only: some
    failures. prune: failures one after the other, each asking only for what all before have left, and none once nothing is left.
    """
    spark = origins.sparkSession
    shipped = spark.sparkContext.broadcast((f, _scenarios(links, only)))
    members = staged(_units(origins, f, denied).select("lo", "plen", "unit", "beh", "origin", "deny"), "units")

    def run(batches):
        facts, scenarios = shipped.value
        cuts, last = {}, [None, None, None]
        hop_of = {(v, pv): u for u, xs in facts.links.items() for v, _, pv, *_ in xs}

        def states(beh: int, lo: int, plen: int, origin: dict) -> tuple[dict, dict]:
            if last[0] != beh:
                base = routing.scratch(facts, proto, lo, plen, origin, routing._hiding(facts, lo, plen))
                last[:] = [beh, base, {}]
            return last[1], last[2]

        for pdf in batches:
            rows = []
            for r in pdf.itertuples(index=False):
                origin, hide = routing._origin(r.origin, proto), routing._hiding(facts, r.lo, r.plen)
                deny = {(hop_of[n, p], n) for n, p in json.loads(r.deny) if (n, p) in hop_of}
                base, after = states(r.beh, r.lo, r.plen, origin)
                best = routing._final(base)
                held = {n: x for n in facts.links if n not in origin and (x := value_of(kind, best, deny, n))}
                rows += [(r.unit, 0, n, x, 0) for n, x in held.items()]
                left = dict(held)
                for (a, b), s in scenarios.items():
                    if prune and not left:
                        break
                    if s not in after:
                        if s not in cuts:
                            cuts[s] = without(facts, a, b)
                        if incremental:
                            rounds, looked = routing.replay(cuts[s], proto, r.lo, r.plen, origin, hide, base, {a, b})
                        else:
                            rounds = routing.scratch(cuts[s], proto, r.lo, r.plen, origin, hide)
                            looked = sum(map(len, rounds))
                        after[s] = routing._final(rounds), looked
                    now, looked = after[s]
                    for n, x in list((left if prune else held).items()):
                        y = value_of(kind, now, deny, n)
                        if x != y:
                            rows.append((r.unit, s, n, y, looked))
                            left.pop(n, None)
            yield pd.DataFrame(rows, columns=["unit", "scenario", "src", "value", "evaluated"])

    one = members.groupBy("unit").agg(F.min(F.struct("lo", "plen", "beh", "origin", "deny")).alias("p")).select("unit", "p.*")
    # the units of a behaviour come one after the other, so each failure is simulated once for it
    parts = routing._parts(spark, groups)
    found = one.repartition(parts, "beh").sortWithinPartitions("beh").mapInPandas(run, LOST)
    return found, members.select("lo", "plen", "unit")


def lost_by_link(origins: DataFrame, links: DataFrame, f: routing.Facts, denied: DataFrame | None = None, proto: str = "igp", incremental: bool = True, groups: int | None = None, kind="reach", only: list[int] | None = None, prune: bool = False) -> DataFrame:
    """(scenario, src, lo, plen): properties that the failure of one link (scenario) takes away or changes; scenario 0 lists what holds without failure."""
    found, members = values_by_link(origins, links, f, denied, proto, incremental, groups, kind, only, prune)
    return members.join(found, "unit").select("scenario", "src", "lo", "plen")


def survive(lost: DataFrame) -> DataFrame:
    """(src, lo, plen) that hold without failure and under every single one: one grouped aggregate."""
    return lost.groupBy("src", "lo", "plen").agg(F.max("scenario").alias("s")).where("s = 0").select("src", "lo", "plen")


def resilient_parts(pairs: list[tuple[int, int]]) -> dict[int, int]:
    """{node: part} of distinct links between two nodes: nodes of a part stay connected whichever one link fails, others don't.

    A link outside a spanning forest closes a cycle with the tree path between its ends, so none of these fails alone:
    the path's nodes become one part. Each tree link is merged once, so the work follows the links.
    """
    near = defaultdict(list)
    for a, b in pairs:
        near[a].append(b)
        near[b].append(a)
    up, depth = {}, {}
    for start in near:
        if start in depth:
            continue
        up[start], depth[start], level = start, 0, [start]
        while level:
            after = []
            for n in level:
                for x in near[n]:
                    if x not in depth:
                        up[x], depth[x] = n, depth[n] + 1
                        after.append(x)
            level = after
    top = {n: n for n in near}  # towards the highest node of the part

    def find(n: int) -> int:
        while top[n] != n:
            top[n] = n = top[top[n]]
        return n

    for a, b in pairs:
        if up[a] == b or up[b] == a:
            continue
        a, b = find(a), find(b)
        while a != b:
            if depth[a] < depth[b]:
                a, b = b, a
            top[a] = up[a]
            a = find(a)
    return {n: find(n) for n in near}


def survivors(pairs: DataFrame, by: str) -> DataFrame:
    """(by, src, dst): node pairs of each network of pairs(by, a, b) that stay connected under every single link failure.

    What `survive(lost_by_link(...))` holds for loopbacks in an IGP without policies and access lists, where reaching is
    being connected, but without a simulation of each destination under each failure. The links of a network are
    searched in one task; pairs are spread over all.
    """
    e = pairs.select(by, F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).where("a < b").distinct()

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        if len(pdf) > routing.MAX_FACT_ROWS:
            raise ValueError(f"more than {routing.MAX_FACT_ROWS} links of one network; split it by area first")
        found = resilient_parts(list(zip(pdf["a"].tolist(), pdf["b"].tolist())))
        return pd.DataFrame({by: pdf[by].iloc[0], "part": found.values(), "src": found.keys()})

    parts = staged(e.groupBy(by).applyInPandas(run, f"{by} bigint, part bigint, src bigint"), "parts")
    both = salted_join(parts, parts.withColumnRenamed("src", "dst"), [by, "part"], tasks=routing._parts(pairs.sparkSession, None))
    return both.where("src <> dst").select(by, "src", "dst")


def _path(best: dict, node: int) -> tuple:
    """Next hops from a node on, by first best routes."""
    out = [node]
    while (rs := best.get(out[-1])) and rs[0][routing.NH] != out[-1] and len(out) <= len(best):
        out.append(rs[0][routing.NH])
    return tuple(out) if best.get(node) else ()


def moved_pairs(origins: DataFrame, links: DataFrame, f: routing.Facts, proto: str = "igp", groups: int | None = None) -> DataFrame:
    """(scenario, moved, costlier): for each failed link, how many (node, prefix) change their path or lose it, and how many of them its cost too; 0 is listed."""
    spark = origins.sparkSession
    shipped = spark.sparkContext.broadcast((f, _scenarios(links, None)))
    members = _units(origins, f, None)

    def run(batches):
        facts, scenarios = shipped.value
        cost = lambda b: b[0][routing.COST] if b else None
        cuts = {s: without(facts, a, b) for (a, b), s in scenarios.items()}
        for pdf in batches:
            rows = []
            for r in pdf.itertuples(index=False):
                origin, hide = routing._origin(r.origin, proto), routing._hiding(facts, r.lo, r.plen)
                base = routing.scratch(facts, proto, r.lo, r.plen, origin, hide)
                before = routing._final(base)
                paths = {n: _path(before, n) for n in facts.links}
                for (a, b), s in scenarios.items():
                    after = routing._final(routing.replay(cuts[s], proto, r.lo, r.plen, origin, hide, base, {a, b})[0])
                    moved = [n for n in facts.links if paths[n] != _path(after, n)]
                    rows.append((s, r.n * len(moved), r.n * sum(cost(before.get(n, ())) != cost(after.get(n, ())) for n in moved)))
            yield pd.DataFrame(rows, columns=["scenario", "moved", "costlier"])

    one = members.groupBy("beh").agg(F.min(F.struct("lo", "plen", "origin")).alias("p"), F.count("*").alias("n")).select("beh", "p.*", "n")
    got = one.repartition(routing._parts(spark, groups), "beh").mapInPandas(run, "scenario bigint, moved bigint, costlier bigint")
    return got.groupBy("scenario").agg(F.sum("moved").alias("moved"), F.sum("costlier").alias("costlier"))
