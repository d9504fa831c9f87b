"""Networks built from the given tables: directed links, origins, access lists, rule logs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import ip
from ..state import staged, table

LOCAL = 100  # port towards hosts
SUPPLIER_NET = 167772160  # 10.0.0.0
CUSTOMER_NET = 184549376  # 11.0.0.0
RULE_NET = 201326592  # 12.0.0.0


def with_ports(undirected: DataFrame) -> DataFrame:
    """links(u, pu, v, pv, cost) in both directions from (a, b, cost); a port is 1 + the rank of the neighbour's id at the node."""
    e = undirected.select(F.col("a").cast("bigint").alias("u"), F.col("b").cast("bigint").alias("v"), F.col("cost").cast("bigint").alias("cost"))
    both = e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v"), "cost")).distinct()
    out = both.withColumn("pu", F.row_number().over(Window.partitionBy("u").orderBy("v")))
    return out.withColumn("pv", F.row_number().over(Window.partitionBy("v").orderBy("u"))).select("u", "pu", "v", "pv", "cost")


def without_link(links: DataFrame, a: int, b: int) -> DataFrame:
    """Ports keep their numbers when a link fails."""
    return links.where(~(((F.col("u") == a) & (F.col("v") == b)) | ((F.col("u") == b) & (F.col("v") == a))))


def backbone_links(spark: SparkSession, d: str) -> DataFrame:
    """N1: 25 nations, ring and chords, and the 12 busiest further trade pairs; cost from the pair's trade."""
    li, o = table(spark, d, "lineitem").select("l_orderkey", "l_suppkey"), table(spark, d, "orders").select("o_orderkey", "o_custkey")
    c = table(spark, d, "customer").select("c_custkey", F.col("c_nationkey").alias("cn"))
    s = table(spark, d, "supplier").select("s_suppkey", F.col("s_nationkey").alias("sn"))
    # nations per order first: lineitem then meets one narrow row an order
    on = o.join(c, o.o_custkey == c.c_custkey).select("o_orderkey", "cn")
    trade = li.join(s, li.l_suppkey == s.s_suppkey).join(on, F.col("l_orderkey") == F.col("o_orderkey")).where("sn <> cn")
    trade = trade.groupBy(F.least("sn", "cn").alias("a"), F.greatest("sn", "cn").alias("b")).agg(F.count("*").alias("n"))
    n = table(spark, d, "nation").select(F.col("n_nationkey").alias("n1"))
    ring = n.select("n1", ((F.col("n1") + 5) % 25).alias("n2")).unionByName(n.where("n1 % 2 = 0").select("n1", ((F.col("n1") + 1) % 25).alias("n2")))
    ring = ring.select(F.least("n1", "n2").alias("a"), F.greatest("n1", "n2").alias("b")).distinct()
    more = trade.join(ring, ["a", "b"], "left_anti").orderBy(F.desc("n"), "a", "b").limit(12).select("a", "b")
    pairs = ring.unionByName(more)
    return with_ports(pairs.join(trade, ["a", "b"], "left").select("a", "b", (1 + F.coalesce("n", F.lit(0)) % 10).alias("cost")))


def origin_rows(df: DataFrame, node: str, lo, plen: int = 24) -> DataFrame:
    """origins(node, lo, plen, port, med, as_path)."""
    return df.select(
        F.col(node).cast("bigint").alias("node"), lo.cast("bigint").alias("lo"), F.lit(plen).alias("plen"), F.lit(LOCAL).alias("port"), F.lit(0).cast("bigint").alias("med"), F.lit("").alias("as_path")
    )


def supplier_origins(spark: SparkSession, d: str) -> DataFrame:
    return origin_rows(table(spark, d, "supplier").select("s_suppkey", "s_nationkey"), "s_nationkey", F.lit(SUPPLIER_NET) + 256 * F.col("s_suppkey"))


def loopbacks(nodes: DataFrame, node: str = "node") -> DataFrame:
    """One /32 a node: its own number."""
    return origin_rows(nodes.select(node).distinct(), node, F.col(node), 32)


def backbone_denied(links: DataFrame, origins: DataFrame) -> DataFrame:
    """Inbound access lists of N1 as denied(node, port, lo, plen): supplier k on u to v where (k + u + 2 v) mod 11 = 0. By rest, not by pairs."""
    l = links.select("u", "v", "pv").withColumn("r", F.pmod(-(F.col("u") + 2 * F.col("v")), F.lit(11)))
    k = origins.select("lo", "plen").distinct().withColumn("r", F.pmod((F.col("lo") - SUPPLIER_NET) / 256, F.lit(11)).cast("bigint"))
    return l.join(k, "r").select(F.col("v").alias("node"), F.col("pv").alias("port"), "lo", "plen")


def backbone_lists(links: DataFrame, origins: DataFrame) -> DataFrame:
    """Access lists of N1 in both directions, six overlapping ranges of suppliers each: acl(node, port, dir, seq, dst_lo, dst_hi, permit).

    On the directed link u to v: at v inbound where u + v is odd, else at u outbound. Rule j begins at supplier
    (37 u + 11 v + 53 j) mod s, s being the number of suppliers, holds 1 + (7 j + u) mod 40 of them, ends 64 addresses
    short, and permits where u + v + j is a multiple of 3.
    """
    s = origins.select("lo").distinct().count()
    j = links.select("u", "pu", "v", "pv").withColumn("j", F.explode(F.sequence(F.lit(0), F.lit(5))))
    first = F.pmod(37 * F.col("u") + 11 * F.col("v") + 53 * F.col("j"), F.lit(s))
    lo = F.lit(SUPPLIER_NET) + 256 * first
    hi = lo + 256 * (1 + F.pmod(7 * F.col("j") + F.col("u"), F.lit(40))) - 65
    odd = (F.col("u") + F.col("v")) % 2 == 1
    return j.select(
        F.when(odd, F.col("v")).otherwise(F.col("u")).alias("node"), F.when(odd, F.col("pv")).otherwise(F.col("pu")).alias("port"), F.when(odd, "in").otherwise("out").alias("dir"),
        F.col("j").alias("seq"), lo.alias("dst_lo"), hi.alias("dst_hi"), ((F.col("u") + F.col("v") + F.col("j")) % 3 == 0).alias("permit"),
    )


def fat_tree_links(spark: SparkSession, k: int) -> DataFrame:
    """N2(k): cores, then aggregation by pod, then edge by pod; cost 1."""
    h = k // 2
    agg0, edge0 = h * h, h * h + k * h
    pod = spark.range(k).withColumnRenamed("id", "pod").crossJoin(spark.range(h).withColumnRenamed("id", "i")).crossJoin(spark.range(h).withColumnRenamed("id", "j"))
    agg = F.lit(agg0) + F.col("pod") * h + F.col("i")
    up = pod.select((F.col("i") * h + F.col("j")).alias("a"), agg.alias("b"))
    down = pod.select(agg.alias("a"), (F.lit(edge0) + F.col("pod") * h + F.col("j")).alias("b"))
    return with_ports(up.unionByName(down).withColumn("cost", F.lit(1)))


def fat_tree_origins(spark: SparkSession, d: str, k: int) -> DataFrame:
    """One /24 a customer, dealt to the edge switches by key."""
    h = k // 2
    edges, edge0 = k * h, h * h + k * h
    c = table(spark, d, "customer").select("c_custkey")
    return origin_rows(c.withColumn("n", F.col("c_custkey") % edges + edge0), "n", F.lit(CUSTOMER_NET) + 256 * F.col("c_custkey"))


def fat_tree_speakers(links: DataFrame, max_paths: int = 1) -> DataFrame:
    return links.select(F.col("u").alias("node")).distinct().select("node", (F.col("node") + 64512).alias("asn"), F.col("node").alias("router_id"), F.lit(max_paths).alias("max_paths"))


def provider_pairs(spark: SparkSession, d: str, regions: list[int]) -> DataFrame:
    """(region, a, b) of N3: for each region's suppliers a chain by key and the n/2 pairs that share most orders. All regions in one pass over lineitem."""
    n = table(spark, d, "nation").where(F.col("n_regionkey").isin(regions)).select(F.col("n_nationkey").alias("s_nationkey"), F.col("n_regionkey").cast("bigint").alias("region"))
    s = table(spark, d, "supplier").select(F.col("s_suppkey").cast("bigint").alias("a"), "s_nationkey").join(F.broadcast(n), "s_nationkey").select("region", "a")
    # a window a region: whoever simulates or searches a network has its nodes in one task anyway
    chain = s.withColumn("b", F.lead("a").over(Window.partitionBy("region").orderBy("a"))).where("a is not null and b is not null")
    li = table(spark, d, "lineitem").select("l_orderkey", F.col("l_suppkey").cast("bigint").alias("a")).join(s, "a").distinct()
    common = li.join(li.withColumnRenamed("a", "b"), ["region", "l_orderkey"]).where("a < b").groupBy("region", "a", "b").agg(F.count("*").alias("n"))
    common, out = staged(common, "n3-common"), chain
    for r in s.groupBy("region").count().collect():  # a row a region
        out = out.unionByName(common.where(F.col("region") == r["region"]).orderBy(F.desc("n"), "a", "b").limit(r["count"] // 2).select("region", "a", "b"))
    return out.distinct()


def provider_links(spark: SparkSession, d: str, region: int) -> DataFrame:
    """N3 of one region as links with ports, cost 1."""
    return with_ports(provider_pairs(spark, d, [region]).select("a", "b", F.lit(1).alias("cost")))


def rule_log(spark: SparkSession, d: str) -> DataFrame:
    """N4: lineitem as a log of rules (node, lo, plen, port, absent, acl, ts and the order of its rows)."""
    li = table(spark, d, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_returnflag", "l_linestatus", "l_shipdate")
    s = table(spark, d, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), F.col("s_nationkey").cast("bigint").alias("node"))
    lo24 = F.lit(RULE_NET) + F.floor(F.col("l_partkey") / 4) * 256
    plen = F.when(F.col("l_linenumber") == 7, 20).otherwise(24)
    return li.join(s, "l_suppkey").select(
        "node", ip.masked(lo24, plen).alias("lo"), plen.alias("plen"), (1 + (F.col("l_linenumber") + F.col("l_suppkey")) % 4).cast("int").alias("port"),
        (F.col("l_returnflag") == "R").alias("absent"), (F.col("l_linestatus") == "F").alias("acl"), F.col("l_shipdate").alias("ts"), "l_orderkey", "l_linenumber",
    )


def rules_at(log: DataFrame, cut: str) -> DataFrame:
    """fib(node, lo, plen, port) at a time: the latest row of each device and prefix wins."""
    order = F.struct("ts", "l_orderkey", "l_linenumber")
    last = log.where(F.col("ts") < F.lit(cut).cast("timestamp_ntz")).groupBy("node", "lo", "plen").agg(F.max_by(F.struct("port", "absent"), order).alias("r"))
    return last.where("not r.absent").select("node", "lo", "plen", "r.port")


def feed(spark: SparkSession, d: str) -> DataFrame:
    """N5: events as route changes, with the key of their properties."""
    e = table(spark, d, "events").select("event_id", "ts", "user_id", "event_type", F.from_json("props", "k int").getField("k").alias("k"))
    kind = F.create_map(*[F.lit(x) for x in ("click", "announce", "purchase", "attribute", "error", "withdraw", "signup", "config", "view", "refresh")])
    return e.withColumn("kind", kind[F.col("event_type")])


# --- F0: the running example ---

F0_LINKS = [(1, 2, 3, 3), (2, 2, 3, 4), (2, 3, 4, 3), (3, 2, 4, 2), (3, 1, 5, 2), (4, 1, 5, 3)]
F0_PREFIXES = [(16843008, 24), (16843264, 24), (16908288, 16)]


def running_example(spark: SparkSession) -> dict[str, DataFrame]:
    """Routers A-E = 1-5: links, origins at E, the outbound filter at E:2 and the inbound access list at D:2."""
    rows = [(u, pu, v, pv, 1) for a, pa, b, pb in F0_LINKS for u, pu, v, pv in ((a, pa, b, pb), (b, pb, a, pa))]
    links = spark.createDataFrame(rows, "u long, pu int, v long, pv int, cost long")
    origins = spark.createDataFrame([(5, lo, n, 1, 0, "") for lo, n in F0_PREFIXES], "node long, lo long, plen int, port int, med long, as_path string")
    policy = spark.createDataFrame([(5, 2, "out", 1, 16908288, 16, "deny")], "node long, port int, dir string, seq int, match_lo long, match_plen int, action string")
    acl = spark.createDataFrame([(4, 2, "in", i, lo, lo + 255, False) for i, (lo, n) in enumerate(F0_PREFIXES[:2])], "node long, port int, dir string, seq int, dst_lo long, dst_hi long, permit boolean")
    ports = spark.createDataFrame([(1, 1), (2, 1), (5, 1)], "node long, port int")
    return {"links": links, "origins": origins, "policy": policy, "acl": acl, "ports": ports}
