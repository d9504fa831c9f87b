"""Stage 1: routing as a fixpoint, from scratch and incrementally.

Prefixes of one protocol are independent (summaries aside). Prefixes with the same origins, the same outcome of every
policy's prefix match and the same hiding summaries have the same rounds: they are one behaviour. A network has few
behaviours however many prefixes it carries, so each one's whole fixpoint is run once, inside one task, without
driver rounds; rules for prefixes are a join of behaviours with their members. Topology, sessions and policies are the
small side (bounded by the network, not by its routes); they are shipped as `Facts` behind a size check.

The result is a trace: the members of each behaviour, and for each behaviour the best routes of every synchronous
round in which they changed. An update replays the rounds against the old trace and re-evaluates only nodes with a
changed neighbour or changed facts, so its result equals a run from scratch, also where several stable states
exist. Only behaviours that a change can reach are replayed, and only changed rules come out.
"""

from __future__ import annotations

import json
from collections import defaultdict
from collections.abc import Callable
from dataclasses import dataclass, field, replace

import pandas as pd
from pyspark import cloudpickle
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..state import Layered, kept, staged
from . import select

ROUTES = "array<struct<node: bigint, nh: bigint, port: int, cost: bigint, lp: int, path_len: int, as_path: string, rank: int>>"
RUNS = f"beh bigint, lo bigint, plen int, origin string, rounds string, routes {ROUTES}"
MOVED = "array<struct<node: bigint, old: array<int>, new: array<int>>>"
CHANGES = "node bigint, lo bigint, plen int, old array<int>, new array<int>"
MAX_ROUNDS = 400
MAX_FACT_ROWS = 20_000_000

# a route: (lp, as_path, origin, med, kind, cost, nh, port, comm, source, summary); kind: l(ocal), e(bgp), i(bgp), g (igp)
LP, PATH, ORIGIN, MED, KIND, COST, NH, PORT, COMM, SOURCE = range(10)


@dataclass
class Facts:
    """What every group needs of the network: neighbours, AS numbers, policies, summaries, multipath."""

    links: dict = field(default_factory=dict)  # node -> [(peer, own port, peer's port, cost, kind, peer is client, self is peer's client)]
    asn: dict = field(default_factory=dict)
    router_id: dict = field(default_factory=dict)
    max_paths: dict = field(default_factory=dict)
    policy: dict = field(default_factory=dict)  # (node, port, 'in'|'out') -> [rule dict by seq]
    summaries: dict = field(default_factory=dict)  # (lo, plen) -> {node: summary_only}
    igp_cost: dict = field(default_factory=dict)  # (node, next hop) -> cost and port of the IGP, where sessions need not be links
    order: tuple | None = None  # own selection criteria: (function of facts and route, -1 where higher is better); None: the public order
    cascade: bool = False  # one pass over the candidates for each criterion (for comparison)

    def __getstate__(self) -> dict:
        return self.__dict__ | {"order": cloudpickle.dumps(self.order)}  # own criteria may be functions without a name

    def __setstate__(self, state: dict) -> None:
        self.__dict__.update(state | {"order": cloudpickle.loads(state["order"])})

    def changed_nodes(self, other: Facts) -> set:
        """Nodes whose own decision may differ because facts differ."""
        out = set()
        for name in ("links", "asn", "router_id", "max_paths"):
            a, b = getattr(self, name), getattr(other, name)
            diff = {n for n in a.keys() | b.keys() if a.get(n) != b.get(n)}
            out |= diff
            if name in ("asn", "router_id"):
                out |= {p[0] for n in diff for f in (self, other) for p in f.links.get(n, [])}
        for k in self.policy.keys() | other.policy.keys():
            if self.policy.get(k) != other.policy.get(k):
                node, port, way = k
                if way == "in":
                    out.add(node)
                else:  # what the peer on that port receives
                    out |= {p[0] for f in (self, other) for p in f.links.get(node, []) if p[1] == port}
        out |= {k[0] for k in self.igp_cost.keys() | other.igp_cost.keys() if self.igp_cost.get(k) != other.igp_cost.get(k)}
        if self.order != other.order:
            out |= self.links.keys() | other.links.keys()
        return out


def _shipped(df: DataFrame, what: str) -> list:
    """Rows of a table that is bounded by the network, behind a check of their number."""
    rows = df.limit(MAX_FACT_ROWS + 1).collect()
    if len(rows) > MAX_FACT_ROWS:
        raise ValueError(f"more than {MAX_FACT_ROWS} {what} are too many to ship; split the network by area first")
    return rows


def facts(links: DataFrame, speakers: DataFrame | None = None, policy: DataFrame | None = None, aggregates: DataFrame | None = None, igp: dict | None = None) -> Facts:
    """Facts from links(u, pu, v, pv, cost[, kind, client, of_client]), one row a direction, and the optional tables.

    igp: {(node, destination): (cost, port)}; then next hops of sessions inside an AS are resolved by it, and
    routes whose next hop it doesn't reach are dropped.
    """
    f = Facts(igp_cost=igp or {}, order=select.route_order())
    by = defaultdict(list)
    for r in _shipped(links, "links"):
        d = r.asDict()
        by[r["u"]].append((r["v"], r["pu"], r["pv"], d.get("cost", 1), d.get("kind") or "ebgp", bool(d.get("client", False)), bool(d.get("of_client", False))))
    f.links = {u: sorted(x) for u, x in by.items()}
    if speakers is not None:
        for r in _shipped(speakers, "speakers"):
            f.asn[r["node"]], f.router_id[r["node"]], f.max_paths[r["node"]] = r["asn"], r["router_id"], r["max_paths"]
    else:
        for u in f.links:
            f.asn[u], f.router_id[u] = u, u
    if policy is not None:
        rules = defaultdict(list)
        for r in _shipped(policy, "policy rules"):
            rules[r["node"], r["port"], r["dir"]].append(r.asDict(True))
        f.policy = {k: sorted(v, key=lambda x: x["seq"]) for k, v in rules.items()}
    if aggregates is not None:
        for r in _shipped(aggregates, "summaries"):
            f.summaries.setdefault((r["lo"], r["plen"]), {})[r["node"]] = bool(r["summary_only"])
    return f


def _covers(p: dict, lo: int, plen: int) -> bool:
    """Whether a policy rule's prefix match holds: exact, or by its range of lengths."""
    size = 1 << (32 - p["match_plen"])
    if lo - lo % size != p["match_lo"] or plen < p["match_plen"]:
        return False
    if p.get("match_ge") is not None or p.get("match_le") is not None:
        return (p.get("match_ge") or 0) <= plen <= (p.get("match_le") or 32)
    return plen == p["match_plen"]


def apply_policy(rules: list, lo: int, plen: int, route: tuple, asn: int) -> tuple | None:
    """First matching rule decides; without a match the route passes unchanged."""
    for p in rules:
        if p.get("match_plen") is not None and not _covers(p, lo, plen):
            continue
        if p.get("match_comm") and p["match_comm"] not in route[COMM]:
            continue
        if p["action"] == "deny":
            return None
        r = list(route)
        if p.get("set_lp") is not None:
            r[LP] = p["set_lp"]
        if p.get("set_med") is not None:
            r[MED] = p["set_med"]
        if p.get("set_comm"):
            r[COMM] = tuple(sorted({*route[COMM], *p["set_comm"]}))
        if p.get("prepend"):
            r[PATH] = (asn,) * p["prepend"] + route[PATH]
        return tuple(r)
    return route


def _receive(f: Facts, proto: str, u: int, link: tuple, routes: tuple, lo: int, plen: int, blocked: dict) -> tuple | None:
    """What u gets from a neighbour, whose best route is given; None: nothing."""
    v, pu, pv, cost, kind, client, of_client = link
    if not routes:
        return None
    r = routes[0]
    if proto == "igp":
        if r[SOURCE] == u:
            return None
        return (0, (), 0, 0, "g", r[COST] + cost, v, pu, (), r[SOURCE])
    if v in blocked:
        return None  # the component is hidden behind a summary at v
    if kind == "ibgp" and r[KIND] == "i" and not of_client and not r[10]:
        return None  # learned inside: on to clients, or from a client to all
    out = apply_policy(f.policy.get((v, pv, "out"), []), lo, plen, r[:10], f.asn[v])
    if out is None:
        return None
    out = list(out)
    if kind == "ebgp":
        out[PATH] = (f.asn[v], *out[PATH])
        out[LP], out[KIND] = 100, "e"
        if f.asn[u] in out[PATH]:
            return None
    else:
        out[KIND] = "i"
        if out[SOURCE] == u:
            return None
    out[NH], out[PORT], out[COST] = v, pu, 0
    if f.igp_cost and kind == "ibgp":
        out[NH] = r[NH] if r[KIND] == "i" else v  # a border router names itself, a reflector passes on
        if (u, out[NH]) not in f.igp_cost:
            return None
        out[COST], out[PORT] = f.igp_cost[u, out[NH]]
    got = apply_policy(f.policy.get((u, pu, "in"), []), lo, plen, tuple(out), f.asn[u])
    return None if got is None else (*got, client)


def quality(proto: str, r: tuple, f: Facts | None = None) -> tuple:
    """Criteria before the multipath cut, best first."""
    if proto == "igp":
        return (r[COST],)
    if f is not None and f.order is not None:
        return tuple(sign * get(f, r) for get, sign in f.order)
    return (-r[LP], 0 if r[KIND] == "l" else 1, len(r[PATH]), r[ORIGIN], r[MED], 0 if r[KIND] != "i" else 1, r[COST])


def _best(f: Facts, proto: str, u: int, cands: list) -> tuple:
    if not cands:
        return ()
    k = f.max_paths.get(u) or 1
    if f.cascade:  # for each criterion the best value, then those that have it
        left = cands
        for i in range(len(quality(proto, cands[0], f))):
            least = min(quality(proto, r, f)[i] for r in left)
            left = [r for r in left if quality(proto, r, f)[i] == least]
        return tuple(sorted(left, key=lambda r: (f.router_id.get(r[NH], r[NH]), r[NH], r[PORT]))[:k])
    top = min(quality(proto, r, f) for r in cands)
    return tuple(sorted((r for r in cands if quality(proto, r, f) == top), key=lambda r: (f.router_id.get(r[NH], r[NH]), r[NH], r[PORT]))[:k])


def _decide(f, proto, u, lo, plen, origin, best_of, blocked):
    cands = [origin[u]] if u in origin else []
    for link in f.links.get(u, ()):
        got = _receive(f, proto, u, link, best_of(link[0]), lo, plen, blocked)
        if got is not None:
            cands.append(got)
    return _best(f, proto, u, cands)


def _local(proto: str, node: int, port: int, med: int, path: tuple, source: int) -> tuple:
    kind = "g" if proto == "igp" else "e" if path else "l"  # with a path: learned from outside at that port
    return (100, path, 0, med, kind, 0, node, port, (), source, True)


def scratch(f: Facts, proto: str, lo: int, plen: int, origin: dict, blocked: dict, max_rounds: int = MAX_ROUNDS) -> list[dict]:
    """Rounds of one prefix: for each round the nodes whose best routes changed."""
    best: dict = {}
    rounds = [{n: _best(f, proto, n, [r]) for n, r in origin.items()}]
    best.update(rounds[0])
    changed = set(rounds[0])
    peers = lambda n: (x[0] for x in f.links.get(n, ()))
    while changed:
        if len(rounds) > max_rounds:
            raise ValueError(f"no stable state for prefix {lo}/{plen} ({proto}); last changes at nodes {sorted(changed)}")
        now = {}
        for u in sorted({p for n in changed for p in peers(n)}):
            b = _decide(f, proto, u, lo, plen, origin, lambda v: best.get(v, ()), blocked)
            if b != best.get(u, ()):
                now[u] = b
        best.update(now)
        changed = set(now)
        if now:
            rounds.append(now)
    return rounds


def replay(f: Facts, proto: str, lo: int, plen: int, origin: dict, blocked: dict, old: list[dict], touched: set, max_rounds: int = MAX_ROUNDS) -> tuple[list[dict], int]:
    """The rounds under new facts from the old rounds; touched: nodes whose own facts changed. Also how many nodes were evaluated."""
    old_best: dict = {}
    new_best: dict = {}  # only where it differs from old_best
    rounds: list[dict] = []
    value = lambda v: new_best[v] if v in new_best else old_best.get(v, ())
    peers = lambda n: (x[0] for x in f.links.get(n, ()))
    evaluated, i, differs = 0, 0, set()
    while True:
        if i > max_rounds + len(old):
            raise ValueError(f"no stable state for prefix {lo}/{plen} ({proto})")
        before = {n: value(n) for n in differs}
        step = old[i] if i < len(old) else {}
        look = touched | {p for n in differs for p in peers(n)} | (differs & step.keys()) | differs
        if i == 0:
            fresh = {n: _best(f, proto, n, [origin[n]]) if n in origin else () for n in touched | step.keys() | origin.keys()}
        else:
            fresh = {u: _decide(f, proto, u, lo, plen, origin, value, blocked) for u in look}
            evaluated += len(look)
        was = {n: value(n) for n in fresh.keys() | step.keys()}
        old_best.update(step)
        for n in list(new_best):
            if new_best[n] == old_best.get(n, ()):
                del new_best[n]
        for n, b in fresh.items():
            if b == old_best.get(n, ()):
                new_best.pop(n, None)
            else:
                new_best[n] = b
        now = {n: value(n) for n in was if value(n) != was[n]}
        for n, b in before.items():
            if n not in was and value(n) != b:
                now[n] = value(n)
        rounds.append(now)
        differs = set(new_best)
        i += 1
        if i >= len(old) and not now and i > 1:
            break
    while rounds and not rounds[-1]:
        rounds.pop()
    return rounds, evaluated


def warm(f: Facts, proto: str, lo: int, plen: int, origin: dict, best: dict, touched: set, max_rounds: int = MAX_ROUNDS) -> tuple[dict, int]:
    """Best routes by going on from converged ones instead of replaying rounds, and how many nodes were evaluated.

    Routes whose chain of next hops crosses a touched node are dropped first, so that no stale cost
    counts up. Where several stable states exist it may settle in another one than a run from scratch.
    """
    stale, size = set(touched), -1
    while size != len(stale):
        size = len(stale)
        stale |= {n for n, rs in best.items() if any(r[NH] in stale and r[NH] != n for r in rs)}
    now = {n: rs for n, rs in best.items() if n not in stale}
    todo = stale | origin.keys() | {p[0] for n in stale for p in f.links.get(n, ())}
    rounds = evaluated = 0
    while todo:
        rounds += 1
        if rounds > max_rounds:
            raise ValueError(f"no stable state for prefix {lo}/{plen} ({proto})")
        evaluated += len(todo)
        fresh = {u: _decide(f, proto, u, lo, plen, origin, lambda v: now.get(v, ()), {}) for u in todo}
        moved = {u for u, b in fresh.items() if b != now.get(u, ())}
        now.update({u: fresh[u] for u in moved})
        todo = {p[0] for u in moved for p in f.links.get(u, ())}
    return {n: b for n, b in now.items() if b}, evaluated


def _dump(rounds: list[dict]) -> str:
    """Rounds as text: for each, node to its routes."""
    return json.dumps([[[n, [[r[LP], list(r[PATH]), *r[2:8], list(r[COMM]), *r[9:]] for r in routes]] for n, routes in sorted(step.items())] for step in rounds], separators=(",", ":"))


def _load(text: str | None) -> list[dict]:
    return [{n: tuple((x[0], tuple(x[1]), *x[2:8], tuple(x[8]), *x[9:]) for x in routes) for n, routes in step} for step in json.loads(text or "[]")]


def _origin(text: str | None, proto: str) -> dict:
    """node -> its own route, from the JSON of a behaviour's origins; of several at one node that of the shortest path, least MED and port."""
    out: dict = {}
    for o in json.loads(text or "[]"):
        path = tuple(int(x) for x in o["as_path"].split()) if o.get("as_path") else ()
        r = _local(proto, int(o["node"]), int(o["port"]), int(o.get("med") or 0), path, int(o["node"]))
        key = lambda x: (len(x[PATH]), x[MED], x[PORT])
        if r[NH] not in out or key(r) < key(out[r[NH]]):
            out[r[NH]] = r
    return out


def _hiding(f: Facts, lo: int, plen: int) -> dict:
    """The nodes that hide the prefix behind a summary."""
    return {n: True for (slo, splen), nodes in f.summaries.items() if splen < plen and lo - lo % (1 << (32 - splen)) == slo for n, only in nodes.items() if only}


def _final(rounds: list[dict]) -> dict:
    out: dict = {}
    for step in rounds:
        out.update(step)
    return out


def _routes(best: dict) -> list[tuple]:
    return [(n, r[NH], r[PORT], r[COST], r[LP], len(r[PATH]), " ".join(map(str, r[PATH])), i + 1) for n, rs in sorted(best.items()) for i, r in enumerate(rs)]


def _ports(best: dict) -> dict:
    return {n: sorted({r[PORT] for r in rs}) for n, rs in best.items() if rs}


def behaviours(origins: DataFrame, f: Facts) -> DataFrame:
    """(lo, plen, origin, beh) of each prefix: its origins as text, and what stands for all that its rounds depend on."""
    o = origins.groupBy("lo", "plen").agg(F.to_json(F.array_sort(F.collect_set(F.struct("node", "port", "med", "as_path")))).alias("origin"))
    masked = lambda n: F.col("lo") - F.pmod(F.col("lo"), F.lit(1 << (32 - n)))
    rules = [(k, p) for k in sorted(f.policy) for p in f.policy[k] if p.get("match_plen") is not None]
    match: list[Column] = []
    for k, p in rules:
        inside = (masked(p["match_plen"]) == p["match_lo"]) & (F.col("plen") >= p["match_plen"])
        ranged = p.get("match_ge") is not None or p.get("match_le") is not None
        match.append(inside & (F.col("plen").between(p.get("match_ge") or 0, p.get("match_le") or 32) if ranged else F.col("plen") == p["match_plen"]))
    for slo, splen in sorted(f.summaries):
        if any(f.summaries[slo, splen].values()):
            match.append((masked(splen) == slo) & (F.col("plen") > splen))
    return o.withColumn("beh", F.xxhash64("origin", F.array(*match) if match else F.lit(0)))


@dataclass(frozen=True)
class Trace:
    """members(lo, plen, beh, origin); runs(beh, lo, plen, origin, rounds, routes), lo and plen those of some member; more: of the summaries."""

    proto: str
    layered_members: Layered
    layered_runs: Layered
    more: Trace | None = None

    @property
    def members(self) -> DataFrame:
        return self.layered_members.rows()

    @property
    def runs(self) -> DataFrame:
        return self.layered_runs.rows()


PREFIX, BEH = ("lo", "plen"), ("beh",)


def _parts(spark, groups: int | None) -> int:
    return groups or max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))


def simulate(origins: DataFrame, f: Facts, proto: str = "bgp", groups: int | None = None, max_rounds: int = MAX_ROUNDS) -> Trace:
    """Trace of all prefixes of origins(node, lo, plen, port, med, as_path), from scratch; behaviours are dealt to `groups` tasks.

    Summaries follow in a second pass: their origins are the distinct nodes with a covered component
    in any group, so no group needs another one's routes.
    """
    spark = origins.sparkSession
    shipped = spark.sparkContext.broadcast(f)
    members = staged(behaviours(origins, f).select("lo", "plen", "beh", "origin"), "members")

    def run(batches):
        facts_ = shipped.value
        for pdf in batches:
            out = []
            for r in pdf.itertuples(index=False):
                rounds = scratch(facts_, proto, r.lo, r.plen, _origin(r.origin, proto), _hiding(facts_, r.lo, r.plen), max_rounds)
                out.append((r.beh, r.lo, r.plen, r.origin, _dump(rounds), _routes(_final(rounds))))
            yield pd.DataFrame(out, columns=["beh", "lo", "plen", "origin", "rounds", "routes"])

    one = members.groupBy("beh").agg(F.min(F.struct("lo", "plen")).alias("p"), F.first("origin").alias("origin")).select("beh", "p.lo", "p.plen", "origin")
    trace = Trace(proto, Layered(members, PREFIX), Layered(staged(one.repartition(_parts(spark, groups), "beh").mapInPandas(run, RUNS), "runs"), BEH))
    if not f.summaries or proto != "bgp":
        return trace
    more = simulate(_summary_origins(trace, f), replace(f, summaries={}), proto, groups, max_rounds)
    return replace(trace, more=more)


def _summary_origins(t: Trace, f: Facts) -> DataFrame:
    """Summaries come up at the nodes that have a route to a covered component at the end, unless the prefix itself is announced."""
    spark = t.runs.sparkSession
    table = spark.createDataFrame([(n, lo, plen) for (lo, plen), nodes in f.summaries.items() for n in nodes], "node long, slo long, splen int")
    end = t.members.select("lo", "plen", "beh").join(t.runs.select("beh", F.explode("routes.node").alias("node")).distinct(), "beh").join(F.broadcast(table), "node")
    size = F.call_function("shiftleft", F.lit(1).cast("bigint"), 32 - F.col("splen"))
    hit = end.where((F.col("plen") > F.col("splen")) & (F.col("lo") - F.pmod(F.col("lo"), size) == F.col("slo")))
    found = hit.select("node", F.col("slo").alias("lo"), F.col("splen").alias("plen"), F.lit(0).alias("port"), F.lit(0).cast("bigint").alias("med"), F.lit("").alias("as_path")).distinct()
    return found.join(t.members.select("lo", "plen"), ["lo", "plen"], "left_anti").select("node", "lo", "plen", "port", "med", "as_path")


@dataclass(frozen=True)
class Update:
    """The new trace, the changed rules (node, lo, plen, old, new: ports in order, null where there is no rule), and what was done."""

    trace: Trace
    changes: DataFrame
    work: DataFrame  # old_beh, new_beh, evaluated: nodes looked at


def update(t: Trace, origins: DataFrame, old: Facts, new: Facts, changed_origins: DataFrame | None = None, groups: int | None = None) -> Update:
    """The trace under new facts and origins (all origins that now hold; changed_origins: those that came or went).

    Facts that change touch all behaviours, whose rounds are replayed at the changed nodes only; origins that change
    touch their own prefixes only, found by a semi-join. The rest is neither read nor written.
    """
    spark, proto = t.runs.sparkSession, t.proto
    touched = old.changed_nodes(new)
    regrouped = old.policy != new.policy or old.summaries != new.summaries  # prefixes may part or meet
    shipped = spark.sparkContext.broadcast((new, touched))

    def run(batches):
        f, nodes = shipped.value
        for pdf in batches:
            out = []
            for r in pdf.itertuples(index=False):
                rounds_text = r.rounds if isinstance(r.rounds, str) else None
                was, now = _origin(r.old_origin if isinstance(r.old_origin, str) else None, proto), _origin(r.origin if isinstance(r.origin, str) else None, proto)
                before, hide = _load(rounds_text), _hiding(f, r.lo, r.plen)
                local = nodes | {n for n in was.keys() | now.keys() if was.get(n) != now.get(n)} | (set(f.links) if r.rehidden else set())
                if before:
                    rounds, looked = replay(f, proto, r.lo, r.plen, now, hide, before, local)
                else:
                    rounds = scratch(f, proto, r.lo, r.plen, now, hide) if now else []
                    looked = sum(map(len, rounds))
                a, b = _ports(_final(before)), _ports(end := _final(rounds))
                moved = [(n, a.get(n), b.get(n)) for n in sorted(a.keys() | b.keys()) if a.get(n) != b.get(n)]
                out.append((r.old_beh, r.new_beh, r.lo, r.plen, r.origin, _dump(rounds), _routes(end), moved, looked))
            yield pd.DataFrame(out, columns=["old_beh", "new_beh", "lo", "plen", "origin", "rounds", "routes", "moved", "evaluated"])

    key = ["lo", "plen"]
    pairs = None
    if regrouped:
        members = behaviours(origins, new).select("lo", "plen", "beh", "origin")
        fresh, gone = members, t.members.select(*key)
    elif changed_origins is not None:
        hit = changed_origins.select(*key).distinct()
        fresh = behaviours(origins.join(hit, key, "left_semi"), new).select("lo", "plen", "beh", "origin")
        members = t.members.join(hit, key, "left_anti").select("lo", "plen", "beh", "origin").unionByName(fresh)
        gone = hit
    else:
        members, fresh, gone = t.members, None, None
    if fresh is not None:
        before = t.members.join(gone.select(*key).distinct(), key, "left_semi").select(*key, F.col("beh").alias("old_beh"))
        pairs = kept(before.join(fresh.withColumnRenamed("beh", "new_beh"), key, "full").select(*key, "old_beh", "new_beh", "origin"), "pairs")
    rehidden = F.lit(old.summaries != new.summaries)
    cols = ["old_beh", "new_beh", "lo", "plen", "old_origin", "origin", "rounds", "rehidden"]
    todo = None
    if pairs is not None:
        one = pairs.groupBy("old_beh", "new_beh").agg(F.min(F.struct(*key)).alias("p"), F.first("origin", ignorenulls=True).alias("origin"))
        one = one.join(t.runs.select(F.col("beh").alias("old_beh"), F.col("origin").alias("old_origin"), "rounds"), "old_beh", "left")
        todo = one.select("old_beh", "new_beh", "p.lo", "p.plen", "old_origin", "origin", "rounds", rehidden.alias("rehidden"))
    if touched and not regrouped:
        same = t.runs.select(F.col("beh").alias("old_beh"), F.col("beh").alias("new_beh"), *key, F.col("origin").alias("old_origin"), "origin", "rounds", rehidden.alias("rehidden")).select(*cols)
        todo = same if todo is None else todo.unionByName(same)
    if todo is None:
        none = spark.createDataFrame([], CHANGES)
        out = Update(t, none, spark.createDataFrame([], "old_beh bigint, new_beh bigint, evaluated bigint"))
    else:
        # as text, since frames hold numbers beside nulls as floats
        todo = todo.withColumns({c: F.col(c).cast("string") for c in ("old_beh", "new_beh")})
        schema = f"old_beh string, new_beh string, lo bigint, plen int, origin string, rounds string, routes {ROUTES}, moved {MOVED}, evaluated bigint"
        ran = todo.repartition(_parts(spark, groups)).mapInPandas(run, schema).withColumns({c: F.col(c).cast("bigint") for c in ("old_beh", "new_beh")})
        ran = kept(ran, "ran")
        moved = ran.select("old_beh", "new_beh", F.explode("moved").alias("m")).select("old_beh", "new_beh", "m.*")
        own = pairs if pairs is not None else spark.createDataFrame([], "lo bigint, plen int, old_beh bigint, new_beh bigint")
        # prefixes of their own pair, and those of a behaviour that stays together
        apart = own.join(moved, own.old_beh.eqNullSafe(moved.old_beh) & own.new_beh.eqNullSafe(moved.new_beh)).select("node", *key, "old", "new")
        if touched and not regrouped:
            stay = t.members if fresh is None else t.members.join(gone.select(*key).distinct(), key, "left_anti")
            both = moved.where("old_beh = new_beh").select(F.col("old_beh").alias("beh"), "node", "old", "new")
            together = stay.select(*key, "beh").join(both, "beh").select("node", *key, "old", "new")
            apart = together if pairs is None else apart.unionByName(together)
        new_runs = ran.where("new_beh is not null").select(F.col("new_beh").alias("beh"), *key, "origin", "rounds", "routes").dropDuplicates(["beh"])
        if regrouped:
            trace = Trace(proto, Layered(staged(members, "members"), PREFIX), Layered(staged(new_runs, "runs"), BEH), t.more)
        else:
            stay_in = t.layered_members if fresh is None else t.layered_members.replaced(gone, fresh, "members")
            trace = Trace(proto, stay_in, t.layered_runs.replaced(new_runs, new_runs, "runs"), t.more)
        out = Update(trace, kept(apart, "changes"), ran.select("old_beh", "new_beh", "evaluated"))
    if proto != "bgp" or not (old.summaries or new.summaries):
        return out
    plain = replace(new, summaries={})
    had = t.more or Trace(proto, Layered(t.members.limit(0), PREFIX), Layered(t.runs.limit(0), BEH))
    now = _summary_origins(out.trace, new) if new.summaries else origins.limit(0)
    was = had.members.select(*key, F.from_json("origin", "array<struct<node: bigint, port: int, med: bigint, as_path: string>>").alias("o"))
    was = was.select(*key, F.explode("o").alias("o")).select("o.node", *key, "o.port", "o.med", "o.as_path")
    now = kept(now, "summaries")
    diff = was.exceptAll(now.select(*was.columns)).unionByName(now.select(*was.columns).exceptAll(was))
    more = update(had, now, replace(old, summaries={}), plain, diff, groups)
    return Update(replace(out.trace, more=more.trace if new.summaries else None), out.changes.unionByName(more.changes), out.work.unionByName(more.work))


def fib_delta(changes: DataFrame) -> DataFrame:
    """(node, lo, plen, port, diff) of changed rules, a row for each port that went or came."""
    none = F.array().cast("array<int>")
    old, new = F.coalesce("old", none), F.coalesce("new", none)
    c = changes.select("node", "lo", "plen", F.explode(F.concat(F.transform(F.array_except(old, new), lambda x: F.struct(x.alias("port"), F.lit(-1).alias("diff"))), F.transform(F.array_except(new, old), lambda x: F.struct(x.alias("port"), F.lit(1).alias("diff"))))).alias("x"))
    return c.select("node", "lo", "plen", "x.port", "x.diff")


def rib(t: Trace) -> DataFrame:
    """Routes that hold at the end of a trace, ranked."""
    r = t.runs.select("beh", F.explode("routes").alias("r")).select("beh", "r.*")
    out = t.members.select("lo", "plen", "beh").join(r, "beh").select(F.lit(t.proto).alias("proto"), "node", "lo", "plen", "nh", "port", "cost", "lp", "path_len", "as_path", "rank")
    return out if t.more is None else out.unionByName(rib(t.more))


def rules_of(t: Trace) -> DataFrame:
    """(node, lo, plen, ports): each rule with its ports in order; the ports are found once a behaviour."""
    r = t.runs.select("beh", F.explode("routes").alias("r")).groupBy("beh", "r.node").agg(F.array_sort(F.collect_set("r.port")).alias("ports"))
    out = t.members.select("lo", "plen", "beh").join(r, "beh").select("node", "lo", "plen", "ports")
    return out if t.more is None else out.unionByName(rules_of(t.more))


#: administrative preference of the protocols in the global table
PREFERENCE = {"connected": 0, "static": 1, "bgp": 20, "igp": 110}


def fib(*ribs: DataFrame) -> DataFrame:
    """Forwarding rules (node, lo, plen, port) from the protocols' tables; all ranks of the preferred protocol."""
    allr = ribs[0].select("proto", "node", "lo", "plen", "port")
    for r in ribs[1:]:
        allr = allr.unionByName(r.select("proto", "node", "lo", "plen", "port"))
    pref = F.create_map(*[F.lit(x) for kv in PREFERENCE.items() for x in kv])[F.col("proto")]
    allr = allr.withColumn("pref", pref)
    best = allr.groupBy("node", "lo", "plen").agg(F.min("pref").alias("least"), F.collect_set(F.struct("pref", "port")).alias("all"))
    return best.select("node", "lo", "plen", F.explode(F.filter("all", lambda x: x["pref"] == F.col("least"))).alias("x")).select("node", "lo", "plen", F.col("x.port").alias("port"))


def static_rib(static: DataFrame, proto: str = "static") -> DataFrame:
    """Static or connected routes (node, lo, plen, port) as a table of their own."""
    z = F.lit(0)
    return static.select(F.lit(proto).alias("proto"), "node", "lo", "plen", F.col("node").alias("nh"), "port", z.cast("bigint").alias("cost"), z.alias("lp"), z.alias("path_len"), F.lit("").alias("as_path"), F.lit(1).alias("rank"))


def redistribute(source: DataFrame, redist: DataFrame) -> DataFrame:
    """Origins of another protocol from the routes of one, where redist(node, from_proto, metric) says so."""
    r = redist.select("node", F.col("from_proto").alias("proto"), F.col("metric").cast("bigint").alias("med"))
    return source.where("rank = 1").join(F.broadcast(r), ["node", "proto"]).select("node", "lo", "plen", "port", "med", F.lit("").alias("as_path"))


def changed_links(old: Facts, new: Facts) -> tuple[int, int]:
    """How many links came, went or changed, each counted once, and how many there are."""
    a, b = ({(min(u, x[0]), max(u, x[0]), *sorted((x[1], x[2])), *x[3:5]) for u, xs in f.links.items() for x in xs} for f in (old, new))
    return max(len(a - b), len(b - a)), max(len(a), len(b))


def choose_mode(changed_links: int, links: int, threshold: float = 0.5) -> str:
    """From scratch where the change touches more than `threshold` of the links."""
    return "scratch" if changed_links > threshold * max(links, 1) else "incremental"


# --- the same IGP fixpoint as a DataFrame loop: each round one join with the links and one grouped minimum ---


def igp_dataframe(origins: DataFrame, links: DataFrame, max_rounds: int = MAX_ROUNDS) -> DataFrame:
    """(node, lo, plen, nh, port, cost): synchronous rounds until nothing changes; state is written each round."""
    seed = origins.select("node", "lo", "plen", F.col("node").alias("nh"), "port", F.lit(0).cast("bigint").alias("cost"))
    best, mark = seed, None
    edges = links.select(F.col("u").alias("node"), F.col("pu").alias("p"), F.col("v"), F.col("cost").alias("w"))
    for _ in range(max_rounds):
        got = best.withColumnRenamed("node", "v").drop("nh", "port").join(edges, "v")
        got = got.select("node", "lo", "plen", F.col("v").alias("nh"), F.col("p").alias("port"), (F.col("cost") + F.col("w")).alias("cost"))
        new = got.unionByName(seed).groupBy("node", "lo", "plen").agg(F.min(F.struct("cost", "nh", "port")).alias("b"))
        best = staged(new.select("node", "lo", "plen", "b.nh", "b.port", "b.cost"), "igp")
        r = best.agg(F.count("*"), F.sum("cost"), F.sum("nh")).first()
        if tuple(r) == mark:
            return best
        mark = tuple(r)
    raise ValueError("no stable state")


def igp_table(t: Trace) -> dict:
    """{(node, destination): (cost, port)} of an IGP trace over loopbacks, behind a size check."""
    return {(r["node"], r["lo"]): (r["cost"], r["port"]) for r in _shipped(rib(t).where("rank = 1").select("node", "lo", "cost", "port"), "IGP routes")}


def bgp_dataframe(origins: DataFrame, links: DataFrame, speakers: DataFrame, choose: Callable = select.best, max_rounds: int = MAX_ROUNDS) -> DataFrame:
    """The eBGP fixpoint as DataFrame rounds, so that `choose` (select.best or select.best_cascade) is one operator or a chain of them.

    (node, lo, plen, nh, port, path_len): each round is a join with the links, the loop check, and the selection.
    """
    asn = speakers.select("node", "asn", "router_id")
    none = F.array().cast("array<bigint>")
    own = origins.select("node", "lo", "plen", F.lit(1).alias("local"), F.lit(0).alias("path_len"), F.col("med"), F.col("node").alias("router_id"), F.col("node").alias("neighbor"), "port", none.alias("path"))
    e = links.select(F.col("v").alias("sender"), F.col("u").alias("node"), F.col("pu").alias("port"))
    e = e.join(asn.select(F.col("node").alias("sender"), F.col("asn").alias("sender_as"), F.col("router_id")), "sender").join(asn.select("node", F.col("asn").alias("own_as")), "node")
    best, mark = staged(own, "rounds"), None
    for _ in range(max_rounds):
        got = best.select(F.col("node").alias("sender"), "lo", "plen", "path_len", "med", "path").join(e, "sender")
        got = got.withColumn("path", F.concat(F.array("sender_as"), "path")).where(~F.array_contains("path", F.col("own_as")))
        got = got.select("node", "lo", "plen", F.lit(0).alias("local"), (F.col("path_len") + 1).alias("path_len"), "med", "router_id", F.col("sender").alias("neighbor"), "port", "path")
        best = staged(choose(got.unionByName(own), ["node", "lo", "plen"]).select(*own.columns), "rounds")
        r = best.agg(F.count("*"), F.sum(F.xxhash64("node", "lo", "neighbor", "path").cast("decimal(38,0)"))).first()
        if tuple(r) == mark:
            return best.select("node", "lo", "plen", F.col("neighbor").alias("nh"), "port", "path_len")
        mark = tuple(r)
    raise ValueError("no stable state")
