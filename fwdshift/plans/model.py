"""Stage 2: packet equivalence classes as sorted address intervals, built whole or updated in batches.

An atom is an address interval that no rule and no access list cuts; atoms that all elements treat alike form one
class (EC). An element is a node (its ports are the longest match) or an access list at a port (negative id; ports [0]
where it denies). The behaviour of an atom is signed by two 64-bit sums of hashes over (element, ports), so that equal
behaviour is found by a grouped aggregate, and a change of one element is a subtraction and an addition.

An update never looks at what it doesn't change: changed rules become behaviour changes (element, range, old, new),
paired at once where a rule is replaced (idea 1); those of equal (element, old, new) are united (idea 2); atoms under
them are split at their bounds, their signatures shifted, and classes transferred, split off or merged by signature.

Nulls: rules and ranges without element, address or length are errors of the caller and match nothing; empty tables
give one class of all addresses, and no change.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import ip
from ..operators.delta import consolidate
from ..operators.joins import coalesce_ranges, range_join
from ..state import kept, staged

TOP = 4294967296
BLOCK = 16  # bits of the blocks that atoms are windowed in
HASH = "decimal(38,0)"


# --- access lists as elements ---


def element(node="node", port="port", way="dir") -> Column:
    """Id of the access list at a port, negative."""
    return (-F.shiftrightunsigned(F.xxhash64(node, port, way), 2) - 1).cast("bigint")


def denied_ranges(acl: DataFrame) -> DataFrame:
    """(elem, lo, hi): what each list(node, port, dir, seq, dst_lo, dst_hi, permit) denies; the first rule by sequence decides, no rule permits."""
    cols = [c.lower() for c in acl.columns]
    if "src_lo" in cols or "src_hi" in cols:
        src = acl.where("coalesce(src_lo, 0) > 0 or coalesce(src_hi, 4294967295) < 4294967295")
        if not src.isEmpty():
            raise ValueError("access lists by source address aren't supported: a class is a set of destinations")
    rules = acl.where("dst_lo <= dst_hi").select(element().alias("elem"), "seq", F.col("dst_lo").alias("a"), F.col("dst_hi").alias("b"), "permit")
    cuts = rules.select("elem", F.explode(F.array("a", F.col("b") + 1)).alias("lo")).distinct()
    parts = cuts.withColumn("hi", F.lead("lo").over(Window.partitionBy("elem").orderBy("lo")) - 1).where("hi is not null")
    hit = range_join(parts, rules, "lo", "a", "b", ("elem",), bits=BLOCK)
    first = hit.groupBy("elem", "lo", "hi").agg(F.min_by("permit", F.struct("seq", "permit")).alias("permit"))
    return coalesce_ranges(first.where("not permit").select("elem", "lo", "hi"), ["elem"])


# --- full build ---


def atoms(fib: DataFrame, denied: DataFrame | None = None) -> DataFrame:
    """(lo, hi): disjoint intervals that cover the address space and that no rule of fib(lo, plen, ...) and no denied range cuts."""
    p = fib.select("lo", "plen").distinct()
    cut = p.select("lo").unionByName(p.select((ip.hi("lo", "plen") + 1).alias("lo"))).unionByName(p.sparkSession.range(1).select(F.lit(0).cast("bigint").alias("lo")))
    if denied is not None:
        cut = cut.unionByName(denied.select("lo")).unionByName(denied.select((F.col("hi") + 1).alias("lo")))
    cut = cut.where(F.col("lo") < TOP).distinct()
    # blocks of addresses are windowed apart; the last atom of a block ends where the next block begins
    w = Window.partitionBy("b").orderBy("lo")
    inner = cut.withColumn("b", F.shiftright("lo", BLOCK)).withColumn("nxt", F.lead("lo").over(w))
    firsts = inner.groupBy("b").agg(F.min("lo").alias("first"))
    # at most 65,536 rows
    nexts = firsts.withColumn("after", F.lead("first").over(Window.orderBy("b"))).select("b", "after")
    return inner.join(nexts, "b").select("lo", (F.coalesce("nxt", "after", F.lit(TOP)) - 1).alias("hi"))


def rule_ports(fib: DataFrame) -> DataFrame:
    """(node, lo, plen, ports) from rules (node, lo, plen, port) of one row a port."""
    return fib if "ports" in fib.columns else fib.groupBy("node", "lo", "plen").agg(F.array_sort(F.collect_set("port")).alias("ports"))


def lengths_of(*tables: DataFrame) -> list[int]:
    """Prefix lengths in use: at most 33 values."""
    u = tables[0].select("plen")
    for t in tables[1:]:
        u = u.unionByName(t.select("plen"))
    return sorted(r[0] for r in u.distinct().collect())


def lookup(points: DataFrame, rules: DataFrame, lengths: list[int], by: list[str], name: str = "ports") -> DataFrame:
    """points(lo, ...) with the ports of their longest match among rules(node, lo, plen, ports); no row where none matches. by: columns of points that rules have too."""
    if not lengths:
        return points.withColumns({"node": F.lit(None).cast("bigint"), name: F.lit(None).cast("array<int>")}).limit(0) if "node" not in by else points.withColumn(name, F.lit(None).cast("array<int>")).limit(0)
    cols = points.columns
    spread = points.withColumn("plen", F.explode(F.array(*[F.lit(x) for x in lengths]))).withColumn("m", ip.masked("lo", F.col("plen")))
    r = rules.withColumnRenamed("lo", "m").select("node", "m", "plen", "ports")
    group = cols if "node" in by else [*cols, "node"]
    return spread.join(r, [*by, "m", "plen"]).groupBy(*group).agg(F.max_by("ports", "plen").alias(name))


def ec_rows(fib: DataFrame, at: DataFrame) -> DataFrame:
    """(lo, node, ports): the ports of the longest match of each atom at each node, in order; no row where no rule matches."""
    return lookup(at.select("lo"), rule_ports(fib), lengths_of(fib), []).select("lo", "node", "ports")


def _behaviour(fib: DataFrame, at: DataFrame, denied: DataFrame | None) -> DataFrame:
    """(lo, elem, ports) of each atom."""
    rows = ec_rows(fib, at).select("lo", F.col("node").alias("elem"), "ports")
    if denied is None:
        return rows
    hit = range_join(at.select("lo"), denied.select("elem", F.col("lo").alias("a"), F.col("hi").alias("b")), "lo", "a", "b", bits=BLOCK)
    return rows.unionByName(hit.select("lo", "elem", F.array(F.lit(0)).alias("ports")))


def signature(elem: str, ports, seed: int) -> Column:
    """What an element adds to a signature; nothing without ports."""
    c = F.col(ports) if isinstance(ports, str) else ports
    return F.when(c.isNull(), F.lit(0)).otherwise(F.xxhash64(elem, c, F.lit(seed))).cast(HASH)


@dataclass(frozen=True)
class Model:
    """atoms(lo, hi, ec); classes(ec, s1, s2, size: addresses); vectors(ec, elem, ports)."""

    atoms: DataFrame
    classes: DataFrame
    vectors: DataFrame


def _sign(rows: DataFrame) -> DataFrame:
    return rows.groupBy("lo").agg(F.sum(signature("elem", "ports", 1)).alias("s1"), F.sum(signature("elem", "ports", 2)).alias("s2"))


def _signed_atoms(fib: DataFrame, denied: DataFrame | None, at: DataFrame | None = None) -> DataFrame:
    at = staged(atoms(fib, denied), "atoms") if at is None else at
    s = at.join(_sign(_behaviour(fib, at, denied)), "lo", "left").fillna(0, ["s1", "s2"])
    ids = s.groupBy("s1", "s2").agg(F.min("lo").alias("ec"))
    return s.join(ids, ["s1", "s2"]).select("lo", "hi", "ec", "s1", "s2")


def classes(fib: DataFrame, at: DataFrame | None = None, denied: DataFrame | None = None) -> DataFrame:
    """atoms with their class: (lo, hi, ec), ec being the least address of the class. Addresses that no rule matches anywhere form one class too."""
    return _signed_atoms(fib, denied, at).select("lo", "hi", "ec")


def build(fib: DataFrame, denied: DataFrame | None = None) -> Model:
    """The whole model of rules (one row a port, or with ports) and denied ranges."""
    s = staged(_signed_atoms(fib, denied), "signed-atoms")
    found = s.groupBy("ec", "s1", "s2").agg(F.sum(F.col("hi") - F.col("lo") + 1).cast("bigint").alias("size"))
    rep = s.where("lo = ec").select("lo", "hi")
    vectors = _behaviour(fib, rep, denied).select(F.col("lo").alias("ec"), "elem", "ports")
    return Model(s.select("lo", "hi", "ec"), staged(found, "classes"), staged(vectors, "vectors"))


def verify_classes(fib: DataFrame, found: DataFrame, denied: DataFrame | None = None) -> DataFrame:
    """Classes of which the full behaviour vectors don't agree with the hashes: empty if all is well."""
    rows = _behaviour(fib, found.select("lo", "hi"), denied)
    vec = rows.groupBy("lo").agg(F.array_sort(F.collect_list(F.struct("elem", "ports"))).alias("v"))
    v = found.join(vec, "lo", "left").withColumn("v", F.to_json("v"))
    split = v.groupBy("ec").agg(F.count_distinct(F.coalesce("v", F.lit(""))).alias("n")).where("n > 1").select("ec")
    same = v.groupBy(F.coalesce("v", F.lit("")).alias("v")).agg(F.count_distinct("ec").alias("n"), F.min("ec").alias("ec")).where("n > 1").select("ec")
    return split.unionByName(same)


# --- forwarding graphs of classes ---


def forwarding(vectors: DataFrame, links: DataFrame, acl: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """Edges (ec, u, pu, v, pv) and deliveries (ec, node) of classes; access lists take out edges by their inbound and outbound port, and deliveries by the outbound one."""
    out = vectors.where("elem >= 0").select("ec", F.col("elem").alias("u"), F.explode("ports").alias("pu"))
    if acl is not None:
        lists = acl.select("node", "port", "dir").distinct().withColumn("elem", element())
        no = vectors.where("elem < 0").select("ec", "elem").join(lists, "elem")
        out = out.join(no.where("dir = 'out'").select("ec", F.col("node").alias("u"), F.col("port").alias("pu")), ["ec", "u", "pu"], "left_anti")
    ends = links.select("u", "pu", "v", "pv")
    edges = out.join(ends, ["u", "pu"]).select("ec", "u", "pu", "v", "pv")
    if acl is not None:
        edges = edges.join(no.where("dir = 'in'").select("ec", F.col("node").alias("v"), F.col("port").alias("pv")), ["ec", "v", "pv"], "left_anti").select("ec", "u", "pu", "v", "pv")
    local = out.where("pu > 0").join(ends, ["u", "pu"], "left_anti").select("ec", F.col("u").alias("node")).distinct()
    return edges, local


# --- changes of behaviour ---


def rule_changes(old: DataFrame, new: DataFrame) -> DataFrame:
    """(node, lo, plen, old, new) where the ports of a rule differ; null: no rule. One shuffle of both tables, whatever the overlap."""
    both = old.select("node", "lo", "plen", "port", F.lit(0).alias("side")).unionByName(new.select("node", "lo", "plen", "port", F.lit(1).alias("side")))
    ports = lambda side: F.array_sort(F.collect_set(F.when(F.col("side") == side, F.col("port"))))
    g = both.groupBy("node", "lo", "plen").agg(ports(0).alias("old"), ports(1).alias("new"))
    null = lambda c: F.when(F.size(c) > 0, F.col(c)).alias(c)
    return g.where("old <> new").select("node", "lo", "plen", null("old"), null("new"))


def pair_updates(delta: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Batch idea 1 on signed rules: a deletion and an insertion of one prefix at one node make (node, lo, plen, old, new) at once. Returns pairs and what is left over (with diff)."""
    g = delta.groupBy("node", "lo", "plen").agg(
        F.collect_list(F.when(F.col("diff") < 0, F.col("port"))).alias("gone"), F.collect_list(F.when(F.col("diff") > 0, F.col("port"))).alias("came")
    )
    one = (F.size("gone") == 1) & (F.size("came") == 1)
    pairs = g.where(one).select("node", "lo", "plen", F.col("gone")[0].alias("old_port"), F.col("came")[0].alias("new_port"))
    rest = g.where(~one)
    left = rest.select("node", "lo", "plen", F.explode("gone").alias("port"), F.lit(-1).alias("diff")).unionByName(rest.select("node", "lo", "plen", F.explode("came").alias("port"), F.lit(1).alias("diff")))
    return pairs, left


def effects(changes: DataFrame, old_rules: DataFrame, new_rules: DataFrame, pair: bool = True, lengths: list[int] | None = None) -> DataFrame:
    """(elem, lo, hi, old, new): behaviour changes of changed rules (node, lo, plen, old, new), as disjoint ranges of each node.

    A replaced rule with no longer rule inside is its own answer (pair); for the others the changed prefix is cut by
    the longer rules inside it, and both tables are asked for the longest match of each part. Rules inside are
    found by an equi-join on the prefix lengths of the changes. lengths: those in use, if known.
    """
    old_rules, new_rules = rule_ports(old_rules), rule_ports(new_rules)
    outer, lengths = lengths_of(changes), lengths_of(old_rules, new_rules) if lengths is None else lengths
    rules = old_rules.select("node", "lo", "plen").unionByName(new_rules.select("node", "lo", "plen"))
    own = [F.when(F.col("plen") > x, F.lit(x)) for x in outer] or [F.lit(None).cast("int")]
    inside = rules.select("node", F.col("lo").alias("c"), F.col("plen").alias("cl"), F.explode(F.array_compact(F.array(*own))).alias("x"))
    inside = inside.select("node", ip.masked("c", F.col("x")).alias("lo"), F.col("x").alias("plen"), "c", "cl")
    key = ["node", "lo", "plen"]
    if lengths and outer and lengths[-1] > outer[0]:
        inner = changes.select(*key).join(inside, key).distinct()
    else:  # no rule is longer than any changed one
        inner = changes.select(*key, F.col("lo").alias("c"), F.col("plen").alias("cl")).limit(0)
    direct = None
    rest = changes
    if pair:
        both = F.col("old").isNotNull() & F.col("new").isNotNull()
        direct = changes.where(both).join(inner, key, "left_anti")
        rest = changes.where(~both).select(*changes.columns).unionByName(changes.where(both).join(inner, key, "left_semi").select(*changes.columns))
        direct = direct.select(F.col("node").alias("elem"), "lo", ip.hi("lo", "plen").alias("hi"), "old", "new")
    end = ip.hi("lo", "plen")
    cuts = rest.select(*key).join(inner, key).select(*key, F.explode(F.array(F.col("c"), ip.hi("c", F.col("cl")) + 1)).alias("at"))
    cuts = cuts.unionByName(rest.select(*key, F.col("lo").alias("at"))).where(F.col("at") <= end).distinct()
    parts = cuts.withColumn("e", F.coalesce(F.lead("at").over(Window.partitionBy(*key).orderBy("at")) - 1, end))
    parts = parts.groupBy("node", F.col("at").alias("lo")).agg(F.min("e").alias("hi"))
    a, b = (lookup(parts.select("node", "lo"), r, lengths, ["node"], n).select("node", "lo", n) for r, n in ((old_rules, "old"), (new_rules, "new")))
    found = parts.join(a, ["node", "lo"], "left").join(b, ["node", "lo"], "left").where(~F.col("old").eqNullSafe(F.col("new")))
    found = found.select(F.col("node").alias("elem"), "lo", "hi", "old", "new")
    return found if direct is None else direct.unionByName(found)


def acl_effects(old: DataFrame, new: DataFrame) -> DataFrame:
    """(elem, lo, hi, old, new) where the denied ranges (elem, lo, hi) of access lists differ."""
    both = old.select("elem", "lo", "hi", F.lit(0).alias("side")).unionByName(new.select("elem", "lo", "hi", F.lit(1).alias("side")))
    touched = both.groupBy("elem", "lo", "hi").agg(F.count("*").alias("n")).where("n = 1").select("elem").distinct()
    both = both.join(touched, "elem", "left_semi")
    cuts = both.select("elem", F.explode(F.array("lo", F.col("hi") + 1)).alias("at")).distinct()
    parts = cuts.withColumn("hi", F.lead("at").over(Window.partitionBy("elem").orderBy("at")) - 1).where("hi is not null")
    hit = range_join(parts.withColumnRenamed("hi", "end"), both.withColumnsRenamed({"lo": "a", "hi": "b"}), "at", "a", "b", ("elem",), bits=BLOCK)
    deny = lambda side: F.max(F.when(F.col("side") == side, F.lit(1)))
    g = hit.groupBy("elem", F.col("at").alias("lo"), F.col("end").alias("hi")).agg(deny(0).alias("o"), deny(1).alias("n")).where("not (o <=> n)")
    ports = lambda c: F.when(F.col(c) == 1, F.array(F.lit(0)))
    return g.select("elem", "lo", "hi", ports("o").alias("old"), ports("n").alias("new"))


def batch_transfers(found: DataFrame) -> DataFrame:
    """Batch idea 2: union of the packet sets of equal (elem, old, new), as disjoint ranges."""
    text = found.select("elem", "lo", "hi", F.to_json(F.struct("old", "new")).alias("t"))
    run = coalesce_ranges(text, ["elem", "t"])
    s = F.from_json("t", "old array<int>, new array<int>")
    return run.select("elem", "lo", "hi", s["old"].alias("old"), s["new"].alias("new"))


# --- transfer, split, merge ---


@dataclass(frozen=True)
class Moved:
    """What a batch does to a model.

    pieces(alo, lo, hi, ec, new_ec): the touched atoms, cut at the bounds of the transfers; alo: the atom that a piece is of.
    moves(old_ec, new_ec, kind, source): by moved group: 'transfer' (a class as a whole), 'split' (part of one to a new
    class) or 'merge' (to a class of that behaviour); source: the group whose old class new_ec is derived from.
    turns(new_ec, elem, old, new): how the vector of a transferred or new class differs from its source's.
    classes(ec, s1, s2, size): the touched classes; those of no size are gone.
    """

    pieces: DataFrame
    moves: DataFrame
    turns: DataFrame
    classes: DataFrame


def transfer(atoms_: DataFrame, classes_: DataFrame, transfers: DataFrame, ver: int = 1) -> Moved:
    """Apply transfers(elem, lo, hi, old, new) to a model's atoms and classes. New classes are named by their least address and `ver`."""
    t = transfers.select("elem", F.col("lo").alias("tlo"), F.col("hi").alias("thi"), "old", "new")
    cols = ["alo", "ahi", "ec"]
    a = atoms_.select(F.col("lo").alias("alo"), F.col("hi").alias("ahi"), "ec")
    # atoms that hold a bound, and atoms that begin inside a transfer
    bounds = t.select(F.explode(F.array("tlo", F.col("thi") + 1)).alias("at")).where(F.col("at") < TOP).distinct()
    held = range_join(bounds, a, "at", "alo", "ahi", bits=BLOCK).select(*cols, "at")
    begun = range_join(a, t.select("tlo", "thi").distinct(), "alo", "tlo", "thi", bits=BLOCK).select(*cols, F.col("alo").alias("at"))
    starts = held.unionByName(held.select(*cols, F.col("alo").alias("at"))).unionByName(begun).distinct()
    pieces = starts.withColumn("hi", F.coalesce(F.lead("at").over(Window.partitionBy("alo").orderBy("at")) - 1, F.col("ahi")))
    pieces = pieces.select("alo", F.col("at").alias("lo"), "hi", "ec")
    turn = F.struct("elem", "old", "new")
    hit = range_join(pieces.select("lo"), t, "lo", "tlo", "thi", bits=BLOCK).groupBy("lo").agg(F.array_sort(F.collect_set(F.to_json(turn))).alias("turns"))
    pieces = kept(pieces.join(hit, "lo", "left"), "pieces")
    size = F.sum(F.col("hi") - F.col("lo") + 1).cast("bigint").alias("size")
    groups = pieces.where("turns is not null").groupBy("ec", "turns").agg(size, F.min("lo").alias("least"))
    each = groups.select("ec", "turns", F.explode("turns").alias("x")).withColumn("x", F.from_json("x", "elem bigint, old array<int>, new array<int>"))
    by = lambda seed: F.sum(signature("x.elem", "x.new", seed) - signature("x.elem", "x.old", seed)).cast(HASH)
    shift = each.groupBy("ec", "turns").agg(by(1).alias("d1"), by(2).alias("d2"))
    known = classes_.withColumnsRenamed({"size": "whole"})
    g = groups.join(shift, ["ec", "turns"]).join(known, "ec")
    g = g.select("ec", "turns", "size", "least", "whole", (F.col("s1") + F.col("d1")).cast(HASH).alias("t1"), (F.col("s2") + F.col("d2")).cast(HASH).alias("t2"))
    g = kept(g, "groups")
    left = known.join(g.groupBy("ec").agg(F.sum("size").alias("out")), "ec", "left").withColumn("rest", F.col("whole") - F.coalesce("out", F.lit(0)))
    # a class that keeps some of its own and has the signature takes the group in
    there = left.where("rest > 0").select(F.col("s1").alias("t1"), F.col("s2").alias("t2"), F.col("ec").alias("into"))
    w = Window.partitionBy("t1", "t2")
    full = F.col("size") == F.col("whole")
    named = g.join(there, ["t1", "t2"], "left").withColumn("full", full).withColumn("stay", F.min(F.when(full, F.col("ec"))).over(w))
    named = named.withColumn("fresh", F.min("least").over(w) + F.lit(ver).cast("bigint") * TOP)
    named = named.withColumn("new_ec", F.coalesce("into", "stay", "fresh"))
    # one group of those that meet in a new class is its source
    first = F.min(F.struct(F.when(F.col("stay") == F.col("ec"), 0).otherwise(1), "least")).over(w)["least"]
    named = named.withColumn("source", F.col("into").isNull() & (F.col("least") == first))
    kind = F.when(F.col("new_ec") == F.col("ec"), "transfer").when(F.col("source"), "split").otherwise("merge")
    named = kept(named.select("ec", "turns", "size", "t1", "t2", "new_ec", kind.alias("kind"), "source"), "moves")
    moves = named.select(F.col("ec").alias("old_ec"), "new_ec", "kind", "source")
    turns = named.where("source").select("new_ec", F.explode("turns").alias("x")).withColumn("x", F.from_json("x", "elem bigint, old array<int>, new array<int>")).select("new_ec", "x.*")
    out = pieces.join(named.select("ec", "turns", "new_ec"), ["ec", "turns"], "left").select("alo", "lo", "hi", "ec", F.coalesce("new_ec", "ec").alias("new_ec"))
    rest = left.where("out is not null").select("ec", "s1", "s2", F.col("rest").alias("size"))
    into = named.select(F.col("new_ec").alias("ec"), F.col("t1").alias("s1"), F.col("t2").alias("s2"), "size")
    taken = there.join(named.select("new_ec").distinct(), F.col("into") == F.col("new_ec"), "left_semi").join(left.where("out is null"), F.col("into") == F.col("ec")).select("ec", "s1", "s2", F.col("whole").alias("size"))
    all_rows = rest.where("size > 0").unionByName(into).unionByName(taken).groupBy("ec", "s1", "s2").agg(F.sum("size").cast("bigint").alias("size"))
    gone = rest.where("size = 0").join(into.select("ec"), "ec", "left_anti")
    return Moved(out, moves, turns, all_rows.unionByName(gone))


def turned(vectors: DataFrame, moved: Moved) -> DataFrame:
    """(ec, elem, ports) of every transferred or new class: its source's vector with its turns."""
    made = moved.moves.where("source").select("old_ec", F.col("new_ec").alias("ec")).distinct()
    base = vectors.withColumnRenamed("ec", "old_ec").join(made, "old_ec").select("ec", "elem", "ports")
    now = moved.turns.withColumnRenamed("new_ec", "ec")
    return base.join(now.select("ec", "elem"), ["ec", "elem"], "left_anti").select("ec", "elem", "ports").unionByName(now.where("new is not null").select("ec", "elem", F.col("new").alias("ports")))


def applied(model: Model, moved: Moved) -> Model:
    """The model after a batch, as whole tables (the engine keeps them in layers instead)."""
    p, m = moved.pieces, moved.moves
    at = model.atoms.join(p.select(F.col("alo").alias("lo")).distinct(), "lo", "left_anti").select("lo", "hi", "ec").unionByName(p.select("lo", "hi", F.col("new_ec").alias("ec")))
    c = model.classes.join(moved.classes.select("ec"), "ec", "left_anti").select("ec", "s1", "s2", "size").unionByName(moved.classes.where("size > 0"))
    new = turned(model.vectors, moved)
    old = model.vectors.join(moved.classes.where("size = 0").select("ec").unionByName(m.where("source").select(F.col("new_ec").alias("ec"))), "ec", "left_anti")
    return Model(staged(at, "atoms"), staged(c, "classes"), staged(old.select("ec", "elem", "ports").unionByName(new), "vectors"))


def update(model: Model, fib_old: DataFrame, fib_new: DataFrame, changes: DataFrame | None = None, pair: bool = True, batch: bool = True, ver: int = 1) -> tuple[Model, Moved]:
    """The model after rules (node, lo, plen, port) changed. pair, batch: the two ideas, to be switched off for ablation."""
    changes = rule_changes(fib_old, fib_new) if changes is None else changes
    found = effects(kept(changes, "changes"), fib_old, fib_new, pair)
    moved = transfer(model.atoms, model.classes, kept(batch_transfers(found) if batch else found, "transfers"), ver)
    return applied(model, moved), moved


def operations(changes: DataFrame, transfers: DataFrame, moved: Moved) -> dict[str, int]:
    """Counts of one batch: first steps (a changed rule each), second steps (an (element, old, new) each), and classes transferred whole, split off and merged."""
    kinds = {r["kind"]: r["n"] for r in moved.moves.groupBy("kind").agg(F.count("*").alias("n")).collect()}
    two = transfers.select("elem", F.to_json(F.struct("old", "new"))).distinct().count()
    return {"step1": changes.count(), "step2": two, "transfers": kinds.get("transfer", 0), "splits": kinds.get("split", 0), "merges": kinds.get("merge", 0)}


def interval_classes(fib: DataFrame, denied: DataFrame | None = None) -> DataFrame:
    """The interval-atom variant: every atom is a class of its own (only the first batching idea applies to it)."""
    return atoms(fib, denied).withColumn("ec", F.col("lo"))


def maximal(atoms_: DataFrame) -> DataFrame:
    """(lo, hi, ec): neighbouring atoms of one class as one interval, so that models that were cut differently compare."""
    return coalesce_ranges(atoms_.select("ec", "lo", "hi"), ["ec"]).select("lo", "hi", "ec")


def edge_delta(old: DataFrame, new: DataFrame) -> DataFrame:
    return consolidate(old.withColumn("diff", F.lit(-1)).unionByName(new.withColumn("diff", F.lit(1))))
