"""Joins by prefix, range and time that stay equi-joins, so that they hash or merge instead of looping.

Nulls: a null address, bound, time or key matches nothing; left joins keep its row with null values. A range whose
lo exceeds hi holds nothing. Equal rows each count; empty sides give the result of an empty match.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import ip


def lpm_join(points: DataFrame, rules: DataFrame, on: tuple[str, ...] = (), addr: str = "addr", value: str = "port", lengths: list[int] | None = None, how: str = "left") -> DataFrame:
    """Longest-prefix match: for each point the rule of greatest plen that covers it; `value` and plen null where none does.

    Each point is joined once for every prefix length in use (at most 33), on the masked address.
    """
    if lengths is None:
        lengths = sorted(r[0] for r in rules.select("plen").distinct().collect())  # at most 33 values
    if not lengths:
        return points.withColumn("plen", F.lit(None).cast("int")).withColumn(value, F.lit(None).cast(rules.schema[value].dataType))
    cols = points.columns
    spread = points.withColumn("plen", F.explode(F.array(*[F.lit(x) for x in lengths])))
    spread = spread.withColumn("lo", ip.masked(addr, F.col("plen")))
    r = rules.select(*on, "lo", "plen", F.col(value).alias("_value"))
    hit = spread.join(r, [*on, "lo", "plen"]).groupBy(*cols).agg(F.max("plen").alias("plen"), F.max_by("_value", "plen").alias(value))
    if how == "inner":
        return hit
    return points.join(hit, list(cols), "left") if all(c in hit.columns for c in cols) else hit


def range_join(points: DataFrame, ranges: DataFrame, point: str, lo: str, hi: str, on: tuple[str, ...] = (), bits: int = 16) -> DataFrame:
    """Inner join of points with the ranges that hold them: both sides by bucket of 2^bits values, then the exact test.

    A range is repeated for each bucket it touches, a point has one bucket, so no pair comes twice.
    """
    p = points.withColumn("_b", F.shiftright(F.col(point), bits))
    r = ranges.where(F.col(lo) <= F.col(hi)).withColumn("_b", F.explode(F.sequence(F.shiftright(F.col(lo), bits), F.shiftright(F.col(hi), bits))))
    return p.join(r, [*on, "_b"]).where(F.col(point).between(F.col(lo), F.col(hi))).drop("_b")


def asof_join(left: DataFrame, right: DataFrame, on: list[str], ts: str, values: list[str], tolerance: int | None = None) -> DataFrame:
    """For each left row the values of the last right row of equal `on` with time at or before its own (null beyond `tolerance` seconds).

    Union and one window over each key: one shuffle, no pairing of rows.
    """
    lcols = left.columns
    packed = F.struct(F.col(ts), *values)
    u = left.select(*lcols, F.lit(1).alias("_side"), F.lit(None).cast(right.select(packed.alias("s")).schema["s"].dataType).alias("_r")).unionByName(
        right.select(*on, ts, F.lit(0).alias("_side"), packed.alias("_r")), allowMissingColumns=True
    )
    w = Window.partitionBy(*on).orderBy(F.col(ts), F.col("_side")).rowsBetween(Window.unboundedPreceding, 0)
    out = u.withColumn("_r", F.last("_r", ignorenulls=True).over(w)).where("_side = 1")
    if tolerance is not None:
        out = out.withColumn("_r", F.when(F.col(ts).cast("timestamp").cast("long") - F.col(f"_r.{ts}").cast("timestamp").cast("long") <= tolerance, F.col("_r")))
    return out.select(*lcols, *[F.col(f"_r.{v}").alias(v) for v in values])


def interval_join(left: DataFrame, right: DataFrame, on: list[str], ts: str, start: str, end: str, seconds: int = 3600) -> DataFrame:
    """Left rows with the right rows of equal `on` whose interval [start, end] holds their time; both sides by slots of so many seconds too, so a key of many rows is spread."""
    slot = lambda c: F.floor(F.unix_micros(F.col(c).cast("timestamp")) / (seconds * 1_000_000))
    a = left.withColumn("_slot", slot(ts))
    b = right.where(F.col(start) <= F.col(end)).withColumn("_slot", F.explode(F.sequence(slot(start), slot(end))))
    return a.join(b, [*on, "_slot"]).where(F.col(ts).between(F.col(start), F.col(end))).drop("_slot")


def global_rank(df: DataFrame, key: str, bits: int = 12) -> DataFrame:
    """df with `_rank` (from 1) by a whole-number key: ranked within blocks of 2^bits keys, behind the sizes of the blocks before, so no task sorts all rows."""
    block = F.shiftright(F.col(key).cast("bigint"), bits)
    own = df.withColumn("_block", block)
    sizes = own.groupBy("_block").agg(F.count("*").alias("_size"))
    before = sizes.withColumn("_before", F.coalesce(F.sum("_size").over(Window.orderBy("_block").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).select("_block", "_before")  # a row a block
    w = Window.partitionBy("_block").orderBy(key)
    return own.withColumn("_own", F.row_number().over(w)).join(before, "_block").withColumn("_rank", F.col("_own") + F.col("_before")).drop("_block", "_own", "_before")


def coalesce_ranges(df: DataFrame, by: list[str], lo: str = "lo", hi: str = "hi") -> DataFrame:
    """Union of overlapping or adjacent ranges of each group, as disjoint ranges in order."""
    w = Window.partitionBy(*by).orderBy(lo, hi)
    before = F.max(hi).over(w.rowsBetween(Window.unboundedPreceding, -1))
    s = df.withColumn("_new", F.when(before.isNull() | (F.col(lo) > before + 1), 1).otherwise(0))
    s = s.withColumn("_run", F.sum("_new").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return s.groupBy(*by, "_run").agg(F.min(lo).alias(lo), F.max(hi).alias(hi)).drop("_run")


def top_k(df: DataFrame, by: list[str], order: list, k: int) -> DataFrame:
    return df.withColumn("_n", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).where(F.col("_n") <= k).drop("_n")


def salted_join(left: DataFrame, right: DataFrame, on: list[str], salts: int = 16, tasks: int | None = None) -> DataFrame:
    """Inner join with the left side's keys spread over `salts` parts; the right side is repeated for each.

    tasks: by merging in so many tasks, however small the sides are; for few rows with many matches.
    """
    a = left.withColumn("_s", F.pmod(F.xxhash64(*left.columns), F.lit(salts)))
    b = right.withColumn("_s", F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(salts - 1).cast("bigint"))))
    if tasks is not None:
        a, b = a.repartition(tasks, *on, "_s"), b.hint("merge")  # else the repeated side is broadcast, which is small in its files only
    return a.join(b, [*on, "_s"]).drop("_s")
