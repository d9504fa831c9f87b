"""Routing as declared relations: rules with a head, the relations they read, and a plan builder.

A protocol is a set of registered rules; several rules of one head are united. The dependency graph
orders evaluation: relations that depend on themselves run in rounds until they no longer change,
all others once. A change of some inputs touches only what the graph leads to from them.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..state import staged


@dataclass(frozen=True)
class Rule:
    head: str
    body: tuple[str, ...]
    build: Callable[[dict[str, DataFrame]], DataFrame]


_RULES: dict[str, list[Rule]] = {}
ROUTE = "node bigint, lo bigint, plen int, nh bigint, port int, cost bigint"


def register(protocol: str, *rules: Rule) -> None:
    _RULES.setdefault(protocol, []).extend(rules)


def dependency_graph(protocol: str) -> dict[str, set[str]]:
    """head -> relations it reads, over all its rules."""
    g: dict[str, set[str]] = {}
    for r in _RULES[protocol]:
        g.setdefault(r.head, set()).update(r.body)
    return g


def inputs(protocol: str) -> set[str]:
    g = dependency_graph(protocol)
    return {b for body in g.values() for b in body} - g.keys()


def affected(protocol: str, changed: set[str]) -> set[str]:
    """Relations that a change of the given ones can reach."""
    g, out, size = dependency_graph(protocol), set(changed), -1
    while size != len(out):
        size = len(out)
        out |= {h for h, body in g.items() if body & out}
    return out - changed


def recursive(protocol: str) -> set[str]:
    """Relations that depend on themselves."""
    g = dependency_graph(protocol)
    return {h for h in g if h in _reach(g, h)}


def _reach(g: dict[str, set[str]], head: str) -> set[str]:
    seen: set[str] = set()
    todo = list(g[head])
    while todo:
        x = todo.pop()
        if x not in seen:
            seen.add(x)
            todo += g.get(x, ())
    return seen


def evaluate(protocol: str, facts: dict[str, DataFrame], output: str, seed: str = ROUTE, max_rounds: int = 400) -> DataFrame:
    """The output relation from the facts. A recursive rule sees its own relation only from the second round on."""
    missing = inputs(protocol) - facts.keys()
    if missing:
        raise ValueError(f"no facts for {sorted(missing)}")
    rules, loop, have = _RULES[protocol], recursive(protocol), dict(facts)
    heads = list(dict.fromkeys(r.head for r in rules))
    spark = next(iter(facts.values())).sparkSession
    empty = spark.createDataFrame([], seed)  # a recursive relation before its first round

    def run(head: str) -> DataFrame | None:
        out = None
        for r in (r for r in rules if r.head == head):
            if all(b in have or b in loop for b in r.body):
                one = r.build({**{b: empty for b in r.body if b not in have}, **have})
                out = one if out is None else out.unionByName(one)
        return out

    mark = None
    for _ in range(max_rounds):
        for h in heads:
            if h in loop or h not in have:
                got = run(h)
                if got is not None:
                    have[h] = staged(got, "rule") if h in loop else got
        now = have[output]
        r = now.agg(F.count("*"), F.sum(F.xxhash64(*now.columns).cast("decimal(38,0)"))).first()
        if tuple(r) == mark or not loop:
            return now
        mark = tuple(r)
    raise ValueError("no stable state")


def _least(df: DataFrame) -> DataFrame:
    return df.groupBy("node", "lo", "plen").agg(F.min(F.struct("cost", "nh", "port")).alias("b")).select("node", "lo", "plen", "b.nh", "b.port", "b.cost")


register(
    "igp",
    Rule("own", ("origins",), lambda r: r["origins"].select("node", "lo", "plen", F.col("node").alias("nh"), "port", F.lit(0).cast("bigint").alias("cost"))),
    Rule(
        "received", ("best", "links"),
        lambda r: r["best"].select(F.col("node").alias("v"), "lo", "plen", F.col("cost").alias("c")).join(r["links"].select("u", "pu", "v", F.col("cost").alias("w")), "v")
        .select(F.col("u").alias("node"), "lo", "plen", F.col("v").alias("nh"), F.col("pu").alias("port"), (F.col("c") + F.col("w")).alias("cost")),
    ),
    Rule("best", ("own", "received"), lambda r: _least(r["own"].unionByName(r["received"]))),
)
