"""Best-route selection among candidate rows: one grouped reduce, or the cascade of one aggregate and one join a criterion."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: public decision order: (column, higher is better); columns that a table lacks are skipped
CRITERIA: list[tuple[str, bool]] = [
    ("weight", True), ("lp", True), ("local", True), ("path_len", False), ("origin", False), ("med", False), ("ebgp", True), ("igp_cost", False),
    ("age", True), ("router_id", False), ("cluster_len", False), ("neighbor", False), ("port", False),
]
MULTIPATH_LAST = "igp_cost"  # the last criterion that equally good routes must agree in
_CUSTOM: dict[str, Callable[[DataFrame], Column]] = {}
#: value of each criterion for a route of the simulation, from its fields (preference, path, origin, MED, kind, cost, ...)
_ROUTE: dict[str, Callable] = {
    "lp": lambda f, r: r[0], "local": lambda f, r: int(r[4] == "l"), "path_len": lambda f, r: len(r[1]), "origin": lambda f, r: r[2],
    "med": lambda f, r: r[3], "ebgp": lambda f, r: int(r[4] != "i"), "igp_cost": lambda f, r: r[5],
}
_OWN_ROUTE: dict[str, Callable] = {}


def multipath_cut() -> int:
    return [c for c, _ in CRITERIA].index(MULTIPATH_LAST) + 1


def route_order() -> tuple | None:
    """The criteria before the multipath cut for the simulation, as (function of facts and route, sign); None while they are the public ones."""
    if not _OWN_ROUTE:
        return None
    have = _ROUTE | _OWN_ROUTE
    return tuple((have[name], -1 if higher else 1) for name, higher in CRITERIA[: multipath_cut()] if name in have)


def register_criterion(name: str, column: Callable[[DataFrame], Column] | None, position: int, higher: bool = False, route: Callable | None = None) -> None:
    """Add an own criterion at a place in the order: a column computed from candidate rows, and its value route(facts, route) for the simulation."""
    if column is not None:
        _CUSTOM[name] = column
    if route is not None:
        _OWN_ROUTE[name] = route
    CRITERIA.insert(position, (name, higher))


def unregister_criterion(name: str) -> None:
    _CUSTOM.pop(name, None)
    _OWN_ROUTE.pop(name, None)
    CRITERIA[:] = [c for c in CRITERIA if c[0] != name]


def _keys(cands: DataFrame, criteria) -> list[tuple[Column, bool]]:
    out = []
    for name, higher in criteria:
        if name in _CUSTOM:
            out.append((_CUSTOM[name](cands), higher))
        elif name in cands.columns:
            out.append((F.col(name), higher))
    return out


def best(cands: DataFrame, by: list[str], k: int = 1, criteria=None) -> DataFrame:
    """The best candidate of each group; with k > 1 up to k that are equal before the multipath cut. One shuffle whatever the number of criteria."""
    criteria = CRITERIA if criteria is None else criteria
    keys = [(-c.cast("bigint") if higher else c.cast("bigint")) for c, higher in _keys(cands, criteria)]
    rest = [c for c in cands.columns if c not in by]
    if k == 1:
        b = cands.groupBy(*by).agg(F.min_by(F.struct(*rest), F.struct(*keys)).alias("_r"))
        return b.select(*by, "_r.*")
    equal = [(-c.cast("bigint") if higher else c.cast("bigint")) for c, higher in _keys(cands, criteria[: multipath_cut()])]
    q = cands.withColumn("_q", F.dense_rank().over(Window.partitionBy(*by).orderBy(*equal))).withColumn("_n", F.row_number().over(Window.partitionBy(*by).orderBy(*keys)))
    return q.where((F.col("_q") == 1) & (F.col("_n") <= k)).drop("_q", "_n")


def best_cascade(cands: DataFrame, by: list[str], criteria=None) -> DataFrame:
    """The same with two operators a criterion: the group's best value, then a join that keeps the rows that have it."""
    criteria = CRITERIA if criteria is None else criteria
    left = cands
    for i, (c, higher) in enumerate(_keys(cands, criteria)):
        tagged = left.withColumn(f"_c{i}", c)
        top = tagged.groupBy(*by).agg((F.max if higher else F.min)(f"_c{i}").alias(f"_c{i}"))
        left = tagged.join(top, [*by, f"_c{i}"], "left_semi").drop(f"_c{i}")
    return left
