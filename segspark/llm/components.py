"""Connected components over DataFrames, and links inside buckets without all pairs.

``components`` labels every vertex that has an edge with the least id it can reach. Rounds of
neighbour minima and pointer jumps run as joins over edges held in the shared folder; only a count
comes to the driver.

``link`` takes rows (key, t, id): items that share a bucket key may be linked if the Jaccard
similarity of their sets is at least ``share`` percent. No bucket is ever paired with itself:

1. In each bucket the member that meets most others over all tables, its hub, is compared with the
   rest, and what that links is one component. In groups that stay apart, so are a few further
   hubs, which settles small groups: most are chance meetings of unlike items. Only members of a
   bucket in which others than the hub are still apart go on.
2. Two members s and t of one hub's group that are still apart are told by how they differ from
   the hub. With D(x) the symmetric difference of x and the hub's set, n the size of a set and
   q = (100 - share) / (100 + share), s and t are linked exactly if their symmetric difference has
   at most q * (n(s) + n(t)) elements, so D(s) and D(t) have at least
   (e(s) + e(t)) / 2 elements in common, where e(x) = |D(x)| - q * n(x). One of the two, say s, is
   not linked with the hub, so e(s) > q * n(hub). Hence t can be found by the |D(t)| - o + 1 rarest
   elements of D(t) alone, o being what it must share at least, and s by those of D(s). Rare
   elements come first, so what a group's members have in common makes no pairs, and pairs arise
   only among those that deviate from the hub alike.

Both steps lose no pair that shares a bucket, and end in the exact check.
"""

from __future__ import annotations

from collections.abc import Callable
from fractions import Fraction

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import Scratch, forget, keep, met_with, small

#: Pairs of further hubs in a group; groups of up to 2 * SECOND + 1 members need no third step.
SECOND = 3
#: Differences met so often in a group are listed with it, up to a number; all others are counted in a table of their own.
OFTEN, LISTED = 16, 1024


def components(edges: DataFrame) -> DataFrame:
    """(id, label) for each id of edges (a, b): the least id of its component. Kept; the caller forgets it."""
    links = keep(edges.filter("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "edges")
    mark = _mark(links)
    while mark[0]:
        # Large star: every vertex ties its larger neighbours to its least one.
        both = links.union(links.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("low"))
        large = links.select(F.col("b").alias("at"), F.col("a").alias("far")).join(least.withColumnRenamed("a", "at"), "at")
        large = large.select(F.col("far").alias("a"), F.col("low").alias("b")).distinct()
        # Small star: every vertex ties its smaller neighbours, and itself, to the least of them.
        small = large.groupBy("a").agg(F.min("b").alias("low"))
        tied = large.join(small, "a").select(F.explode(F.array("a", "b")).alias("a"), F.col("low").alias("b")).filter("a <> b").distinct()
        tied = keep(tied, "edges")
        forget(links)
        links, before, mark = tied, mark, _mark(tied)
        if mark == before:
            break
    out = keep(links.select(F.col("a").alias("id"), F.col("b").alias("label")).union(links.select("b", "b").distinct()), "labels")
    forget(links)
    return out


def _mark(edges: DataFrame) -> tuple:
    """Equal for equal sets of edges, and not for others but by a collision of 64 bits."""
    return tuple(edges.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("a", "b"))).first())


def alike(x: Column, y: Column, share: int) -> Column:
    """Whether two sets (arrays of distinct elements) have a Jaccard similarity of at least share percent."""
    common = F.size(F.array_intersect(x, y))
    return 100 * common >= share * (F.size(x) + F.size(y) - common)


def labelled(pairs: DataFrame, labels: DataFrame) -> DataFrame:
    """pairs (hub, id) with the labels of both, an id without links being its own."""
    of_hub = labels.select(F.col("id").alias("hub"), F.col("label").alias("hub_label"))
    both = pairs.join(labels, "id", "left").join(of_hub, "hub", "left")
    return both.withColumn("label", F.coalesce("label", "id")).withColumn("hub_label", F.coalesce("hub_label", "hub"))


def unsettled(places: DataFrame, labels: DataFrame) -> DataFrame:
    """(hub, id) of places (key, hub, id) in buckets whose members, the hub left out, have several labels.

    In all other buckets no two are apart but the hub and those it has been compared with, however many
    buckets the hub's group is made of.
    """
    named = places.join(labels, "id", "left").select("key", F.coalesce("label", "id").alias("label"))
    held = named.groupBy("key").agg(F.min("label").alias("low"), F.max("label").alias("high")).filter("low <> high")
    return places.join(held.select("key"), "key", "left_semi").select("hub", "id").distinct()


def mixed(members: DataFrame) -> DataFrame:
    """Of members (hub, id, label, hub_label), the groups in which some two may still need a link; with strange, whether apart from the hub."""
    rows = members.withColumn("strange", F.col("label") != F.col("hub_label"))
    held = rows.groupBy("hub").agg(F.max("strange").alias("some"), F.min("label").alias("low"), F.max("label").alias("high")).filter("some and low <> high")
    return rows.join(held.select("hub"), "hub", "left_semi")


def second_hubs(members: DataFrame) -> DataFrame:
    """Up to 2 * ``SECOND`` members (hub, id) of each group, by least and greatest ids; no id is twice in a group of members.

    Ranks up to a limit are cut in each task before the exchange, so a large group never meets in one.
    """
    of = Window.partitionBy("hub")
    ends = [members.withColumn("at", F.row_number().over(of.orderBy(order))).filter(F.col("at") <= SECOND).select("hub", "id") for order in (F.asc("id"), F.desc("id"))]
    return ends[0].union(ends[1]).distinct()


def _ratio(share: int) -> tuple[int, int]:
    """Numerator and denominator of q, so that bounds are whole numbers, times twice the denominator."""
    q = Fraction(100 - share, 100 + share)
    return q.numerator, q.denominator


def differences(members: DataFrame, with_sets: Callable[[DataFrame], DataFrame], share: int) -> DataFrame:
    """(hub, id, label, n, strange, apart, d, e, take_s, take_t) for members (hub, id, label, strange).

    apart: D(id); d: its size; e: times the denominator of q; take: how many of its elements, the rarest, tell id as s and as t.
    """
    up, down = _ratio(share)
    sided = with_sets(members.withColumnsRenamed({"hub": "a", "id": "b"}))
    apart = F.concat(F.array_except("y", "x"), F.array_except("x", "y"))
    rows = sided.select(F.col("a").alias("hub"), F.col("b").alias("id"), "label", F.size("y").alias("n"), "strange", F.size("x").alias("n_hub"), apart.alias("apart"))
    rows = rows.withColumn("d", F.size("apart")).withColumn("e", down * F.col("d") - up * F.col("n"))
    # What an id must share at least with any partner: as their sizes and differences allow, and t as it is with a strange one.
    most = F.floor(F.col("n") * 100 / F.lit(float(share))) * up
    least = F.greatest(F.lit(1), F.ceil((F.col("e") - most) / (2.0 * down)), F.col("d") - F.floor((up * F.col("n") + most) / F.lit(float(down))))
    least_t = F.greatest(least, F.ceil((F.col("e") + up * F.col("n_hub") + 1) / (2.0 * down)))
    take_s = F.when(F.col("strange"), F.col("d") - least + 1).otherwise(0)
    return rows.withColumn("take_s", take_s).withColumn("take_t", F.col("d") - least_t + 1).drop("n_hub")


def shared(rows: DataFrame) -> DataFrame:
    """(hub, token, times) of differences that some two of different labels, one of them strange, have in common."""
    each = rows.select("hub", "label", "strange", F.explode("apart").alias("token"))
    met = each.groupBy("hub", "token").agg(F.count(F.lit(1)).alias("times"), F.max("strange").alias("some"), F.min("label").alias("low"), F.max("label").alias("high"))
    return met.filter("some and low <> high").select("hub", "token", "times")


def frequent(met: DataFrame) -> DataFrame:
    """(hub, often): the tokens of a group met ``OFTEN`` times or more, ``LISTED`` of them at most, the rarest first."""
    falling = F.row_number().over(Window.partitionBy("hub").orderBy(F.desc("times"), F.desc("token")))
    top = met.filter(F.col("times") >= OFTEN).withColumn("at", falling).filter(F.col("at") <= LISTED)
    return top.groupBy("hub").agg(F.sort_array(F.collect_list(F.struct("times", "token")))["token"].alias("often"))


def counted(rows: DataFrame, met: DataFrame) -> DataFrame:
    """The tokens of rows (hub, id, rare, ...) that met counts, a row each, with times."""
    return rows.select("*", F.explode("rare").alias("token")).drop("rare", "last").join(met, ["hub", "token"])


def told_apart(rows: DataFrame, often: DataFrame) -> DataFrame:
    """rows (hub, id, apart, ...) with apart as rare and last, which holds the tokens that often lists, in its order."""
    none = F.slice("apart", 1, 0)
    listed = rows.join(small(often, 40 + 8 * F.size("often")), "hub", "left").withColumn("last", F.coalesce(F.array_intersect("often", "apart"), none))
    return listed.withColumn("rare", F.array_except("apart", "last")).drop("often", "apart")


def deviating_alike(members: DataFrame, with_sets: Callable[[DataFrame], DataFrame], share: int, scratch: Scratch) -> DataFrame:
    """Pairs (id_a, id_b) of different labels in one hub's group that may share enough differences from the hub.

    Elements that no pair of different labels can share come before all others, then the rarest. Those listed as frequent
    come last and get their places inside the row, so that what many members of a large group have in common makes no rows.
    """
    down = _ratio(share)[1]
    rows = scratch.keep(differences(members, with_sets, share), "differences")
    met = scratch.keep(shared(rows), "shared")
    often = scratch.keep(frequent(met), "frequent")
    cut = told_apart(rows, often).withColumn("before", F.size("rare"))
    of = Window.partitionBy("hub", "id")
    rare = counted(cut, met)
    rare = rare.withColumn("place", F.col("before") - F.count(F.lit(1)).over(of) + F.row_number().over(of.orderBy("times", "token")))
    wanted = F.greatest(F.lit(0), F.greatest("take_s", "take_t") - F.col("before")).cast("int")
    late = cut.withColumn("last", F.slice("last", F.lit(1), wanted)).drop("rare")
    late = late.select("*", F.posexplode("last").alias("at", "token")).withColumn("place", F.col("before") + F.col("at") + 1)
    columns = ["hub", "token", "id", "label", "n", "e", "d", "place", "take_s", "take_t"]
    ranked = rare.select(columns).union(late.select(columns)).withColumn("in_s", F.col("place") <= F.col("take_s")).withColumn("in_t", F.col("place") <= F.col("take_t"))
    ranked = ranked.filter("in_t or in_s").select("hub", "token", "id", "label", "n", "e", (F.col("d") - F.col("place") + 1).alias("left"), "in_t", "in_s")
    ranked = scratch.keep(ranked, "ranked")
    scratch.drop(rows, met, often)
    side = lambda x: ranked.filter(f"in_{x}").select("hub", "token", *(F.col(c).alias(f"{c}_{x}") for c in ("id", "label", "n", "e", "left")))
    s, t = side("s"), side("t")
    sizes = 100 * F.least("n_s", "n_t") >= share * F.greatest("n_s", "n_t")
    # The first element that two have in common leaves enough behind it in both.
    enough = 2 * down * F.least("left_s", "left_t") >= F.col("e_s") + F.col("e_t")
    pairs = s.join(t, (s.hub == t.hub) & (s.token == t.token) & (F.col("label_s") != F.col("label_t")) & sizes & enough)
    return pairs.select(F.least("id_s", "id_t").alias("id_a"), F.greatest("id_s", "id_t").alias("id_b")).distinct()


def link(rows: Callable[[int, int], DataFrame], features: DataFrame, fits: Callable, with_sets: Callable[[DataFrame], DataFrame], share: int, start: int = 3, lots: int = 3, ready: Callable[[DataFrame], None] | None = None) -> DataFrame:
    """(id, label) of every id with a verified link. Kept; the caller forgets it.

    rows(lot, lots): (key, t, id) of the tables whose number t leaves lot when divided by lots; features: one row for each id; fits(a, b):
    what a pair must show to be checked at all, where a and b give a feature's column by name;
    with_sets: pairs (a, b, ...) to the same with the full sets x of a and y of b; ready: is given all
    (id) that may be asked for, before any pair is.

    The first ``start`` tables alone are linked before the others, so that a large group of like
    copies is one component by the time all tables are looked at.
    """
    names = [c for c in features.columns if c != "id"]
    held: list[DataFrame] = []

    def sided(side: str) -> DataFrame:
        return held[0].select(F.col("id").alias(f"id_{side}"), *(F.col(c).alias(f"{c}_{side}") for c in names))

    def of(side: str) -> Callable[[str], Column]:
        return lambda c: F.col(f"{c}_{side}")

    with Scratch() as scratch:

        def checked(ends: DataFrame) -> DataFrame:
            likely = ends.join(sided("a"), "id_a").join(sided("b"), "id_b").filter(fits(of("a"), of("b")))
            likely = scratch.keep(likely.select(F.col("id_a").alias("a"), F.col("id_b").alias("b")), "pairs")
            found = scratch.keep(with_sets(likely).filter(alike(F.col("x"), F.col("y"), share)).select("a", "b"), "links")
            scratch.drop(likely)
            return found

        def ends(pairs: DataFrame) -> DataFrame:
            return pairs.select(F.col("hub").alias("id_a"), F.col("id").alias("id_b"))

        # Tables go in lots, so that the exchanges of one are gone before the next begins. Most keys are met once; those of
        # buckets go to the rows of all, by broadcast while they are few, else to those that a sieve lets through.
        parts = []
        for lot in range(lots):
            part = rows(lot, lots)
            several = scratch.keep(part.groupBy("key").agg(F.count(F.lit(1)).alias("n")).filter("n > 1"), "keys")
            parts.append(scratch.keep(met_with(part, several, "key", 40), "buckets"))
            scratch.drop(several)
        every = parts[0]
        for lot in parts[1:]:
            every = every.union(lot)
        # A bucket's hub is the member that meets most others over all tables: the likeliest centre of a group of copies.
        met = every.groupBy("id").agg(F.sum("n").alias("met"))
        ranked = scratch.keep(every.join(met, "id").drop("n"), "met")
        order = F.shiftleft("met", 24).bitwiseOR(F.col("id").bitwiseAND(F.lit((1 << 24) - 1)))
        hubs = ranked.groupBy("key").agg(F.max_by("id", order).alias("hub"))
        places = scratch.keep(ranked.join(hubs, "key").filter("id <> hub"), "places")
        shared = scratch.keep(places.groupBy("hub", "id").agg(F.min("t").alias("t")), "groups")
        places = places.select("key", "hub", "id")
        scratch.drop(ranked, *parts)
        ids = scratch.keep(shared.select(F.explode(F.array("hub", "id")).alias("id")).distinct(), "ids")
        held.append(scratch.keep(met_with(features, ids, "id", 24), "features"))
        if ready:
            ready(ids)
        edges = checked(ends(shared.filter(F.col("t") < start)))
        labels = components(edges)
        scratch.frames.append(labels)
        at = scratch.keep(labelled(shared, labels), "members")
        open_at = scratch.keep(mixed(at.join(unsettled(places, labels), ["hub", "id"], "left_semi")), "open")
        second = scratch.keep(second_hubs(open_at.select("hub", "id")), "second-hubs")
        more = second.withColumnRenamed("id", "id_a").join(open_at.select("hub", F.col("id").alias("id_b"), F.col("label").alias("label_b")), "hub")
        more = more.join(labels.select(F.col("id").alias("id_a"), F.col("label").alias("label_a")), "id_a", "left").filter(F.coalesce("label_a", "id_a") != F.col("label_b"))
        more = more.select(F.least("id_a", "id_b").alias("id_a"), F.greatest("id_a", "id_b").alias("id_b"))
        # Those that share one of the first tables with their hub have been compared with it.
        edges = edges.union(checked(ends(at.filter((F.col("label") != F.col("hub_label")) & (F.col("t") >= start))).union(more).distinct()))
        found = components(edges)
        at = scratch.keep(mixed(scratch.keep(labelled(unsettled(places, found), found), "members")), "open")
        # Second hubs have been compared with all of their group; they go once most groups are gone.
        rest = scratch.keep(at.drop("strange").join(second, ["hub", "id"], "left_anti"), "members")
        members = scratch.keep(mixed(rest), "open")
        if members.isEmpty():
            return found
        rest = scratch.keep(deviating_alike(members, with_sets, share, scratch), "deviating")
        last = checked(rest)
        if last.isEmpty():
            return found
        scratch.frames.append(found)
        return components(edges.union(last))
