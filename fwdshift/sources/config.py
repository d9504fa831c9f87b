"""Configuration text: lines, line differences and the facts they hold."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import ip
from ..operators.delta import consolidate


def lines(df: DataFrame, key: list[str], text: str = "text") -> DataFrame:
    """One row a line that isn't blank, with its number from 1."""
    return df.select(*key, F.posexplode(F.split(F.col(text), "\n")).alias("n", "line")).where(F.trim("line") != "").withColumn("n", F.col("n") + 1)


def line_diff(old: DataFrame, new: DataFrame, key: list[str], text: str = "text") -> DataFrame:
    """Lines that came and went, as a signed multiset by key."""
    o, n = (lines(x, key, text).select(*key, "line") for x in (old, new))
    return consolidate(o.withColumn("diff", F.lit(-1)).unionByName(n.withColumn("diff", F.lit(1))))


def parse(df: DataFrame, node: str = "node", text: str = "text") -> dict[str, DataFrame]:
    """Facts of a small line language: `network A.B.C.D/n`, `static A.B.C.D/n port p`, `neighbor v port p`, `cost port p value c`, `acl port p deny A.B.C.D/n`."""
    l = lines(df, [node], text).withColumn("line", F.trim("line"))
    net = r"(\d+\.\d+\.\d+\.\d+)/(\d+)"
    g = lambda pattern, i: F.regexp_extract("line", pattern, i)
    lo = lambda pattern, i: ip.masked(ip.parse(g(pattern, i)), g(pattern, i + 1).cast("int"))
    network, static, neighbor, cost, acl = rf"^network {net}$", rf"^static {net} port (\d+)$", r"^neighbor (\d+) port (\d+)$", r"^cost port (\d+) value (\d+)$", rf"^acl port (\d+) deny {net}$"
    has = lambda pattern: l.where(F.col("line").rlike(pattern))
    return {
        "networks": has(network).select(node, lo(network, 1).alias("lo"), g(network, 2).cast("int").alias("plen")),
        "static_routes": has(static).select(node, lo(static, 1).alias("lo"), g(static, 2).cast("int").alias("plen"), g(static, 3).cast("int").alias("port")),
        "neighbors": has(neighbor).select(node, g(neighbor, 1).cast("bigint").alias("peer"), g(neighbor, 2).cast("int").alias("port")),
        "costs": has(cost).select(node, g(cost, 1).cast("int").alias("port"), g(cost, 2).cast("bigint").alias("cost")),
        "acls": has(acl).select(node, g(acl, 1).cast("int").alias("port"), lo(acl, 2).alias("lo"), g(acl, 3).cast("int").alias("plen")),
    }
