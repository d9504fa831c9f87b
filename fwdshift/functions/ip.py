"""IPv4 addresses as unsigned integers in BIGINT, prefixes as (lo, plen)."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def _col(c) -> Column:
    return F.col(c) if isinstance(c, str) else c


def width(plen) -> Column:
    """Number of addresses of a prefix."""
    return F.expr("1L") * F.call_function("shiftleft", F.lit(1).cast("bigint"), F.lit(32) - _col(plen))


def hi(lo, plen) -> Column:
    """Last address of a prefix."""
    return _col(lo) + width(plen) - 1


def masked(addr, plen) -> Column:
    """First address of the prefix of length plen around addr."""
    return _col(addr) - F.pmod(_col(addr), width(plen))


def covers(lo, plen, addr) -> Column:
    return masked(addr, plen) == _col(lo)


def parse(text) -> Column:
    """'a.b.c.d' to its integer; null where it is no address."""
    p = F.split(_col(text), r"\.")
    parts = [F.try_element_at(p, F.lit(i + 1)).try_cast("bigint") for i in range(4)]
    ok = (F.size(p) == 4) & parts[0].between(0, 255) & parts[1].between(0, 255) & parts[2].between(0, 255) & parts[3].between(0, 255)
    return F.when(ok, parts[0] * 16777216 + parts[1] * 65536 + parts[2] * 256 + parts[3])


def to_text(addr) -> Column:
    a = _col(addr)
    return F.concat_ws(".", *[F.pmod(F.shiftright(a, s), F.lit(256)).cast("string") for s in (24, 16, 8, 0)])


def prefix_text(lo, plen) -> Column:
    return F.concat(to_text(lo), F.lit("/"), _col(plen).cast("string"))
