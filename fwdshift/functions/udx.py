"""Functions for SQL: address arithmetic as SQL functions, prefix and interval expansion as table functions."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf


@udtf(returnType="lo bigint, plen int")
class SplitInterval:
    """The fewest prefixes that cover [lo, hi] exactly."""

    def eval(self, lo: int, hi: int):
        while lo is not None and hi is not None and lo <= hi:
            size = lo & -lo or 1 << 32
            while size > hi - lo + 1:
                size >>= 1
            yield lo, 33 - size.bit_length()
            lo += size


@udtf(returnType="lo bigint, plen int")
class ExpandPrefix:
    """The sub-prefixes of a given length."""

    def eval(self, lo: int, plen: int, to: int):
        for i in range(1 << max(0, to - plen)):
            yield lo + (i << (32 - to)), to


def register(spark: SparkSession) -> None:
    """split_interval and expand_prefix as table functions; ip_parse, ip_text, prefix_hi as temporary SQL functions."""
    spark.udtf.register("split_interval", SplitInterval)
    spark.udtf.register("expand_prefix", ExpandPrefix)
    octet = "CAST(element_at(split(t, '[.]'), {}) AS BIGINT)"
    for ddl in (
        "ip_parse(t STRING) RETURNS BIGINT RETURN " + " + ".join(f"{octet.format(i + 1)} * {256 ** (3 - i)}" for i in range(4)),
        "ip_text(a BIGINT) RETURNS STRING RETURN concat_ws('.', CAST(shiftright(a, 24) & 255 AS STRING), CAST(shiftright(a, 16) & 255 AS STRING), CAST(shiftright(a, 8) & 255 AS STRING), CAST(a & 255 AS STRING))",
        "prefix_hi(lo BIGINT, plen INT) RETURNS BIGINT RETURN lo + shiftleft(CAST(1 AS BIGINT), 32 - plen) - 1",
    ):
        spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION " + ddl)
