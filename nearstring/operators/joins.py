"""The filtered approximate join, its parts, and the joins built from it.

Equal strings are joined once: a relation (id, s) becomes distinct strings (sid, s, n),
sid being the smallest id of its string, and ids return at the end. Groups of
candidates carry two ids and two lengths, never strings.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from nearstring.functions import bounds
from nearstring.functions.grams import gram_bag, gram_table, positional_grams
from nearstring.plans.strategy import with_strategy
from nearstring.sources.shared import save

from . import filters as fl
from .meetings import coded, met_pairs

ALL = frozenset({"count", "position", "length"})


def distinct_strings(rel: DataFrame) -> DataFrame:
    """(sid, s, n, copies) of each different string."""
    found = rel.where("s is not null").groupBy("s").agg(F.min("id").alias("sid"), F.count(F.lit(1)).alias("copies"))
    return found.select("sid", "s", F.char_length("s").alias("n"), "copies")


def stored(rel: DataFrame) -> DataFrame:
    """The ids and strings of a relation, saved: joins read them several times, and making them may read and cut whole texts."""
    return save(rel.select("id", "s"), "rows")


def members(rel: DataFrame, strings: DataFrame) -> DataFrame:
    """(sid, id) for every row."""
    return rel.where("s is not null").join(strings.select("s", "sid"), "s").select("sid", "id")


def gram_matches(g1: DataFrame, g2: DataFrame, length: int | None = None, position: int | None = None, strategy: str = "auto", self_join: bool = False, bands: tuple[str, ...] = (), identity: bool = False, hashed: bool = False, count: tuple[int, int] | None = None) -> DataFrame:
    """Joined grams (id1, id2, pos1, pos2, gram, n1, n2).

    The length and position conditions are residuals of the equi-join on gram and so
    act before any grouping. ``bands`` ("length", "position") add buckets of k + 1 to the join key,
    the right side going to its bucket's neighbours too: a gram that all strings have is
    then met only by near lengths or positions, and each pair of them in one bucket. ``hashed``
    joins on a 64-bit hash of the gram, which shrinks wide grams and can only add matches.

    ``count`` (q, k), for two tables of ``signed_grams``, leaves out grams of pairs that their maps show to fail
    the count filter. Let N grams of a string include r repeated ones. A pair that joins c grams shares at least
    c - r1 - r2 - r1*r2 different ones; the filter asks for c of at least max(N1, N2) - k*q, so at most
    2*k*q + r1 + r2 + 2*r1*r2 different grams, and no more bits of a map, are on one side alone.
    """
    maps = ["m0", "m1", "repeats"] if count else []
    gram = F.xxhash64("gram") if hashed else F.col("gram")
    a = g1.select(F.col("id").alias("id1"), F.col("pos").alias("pos1"), F.col("n").alias("n1"), gram.alias("gram"), *[F.col(m).alias(f"{m}1") for m in maps])
    b = g2.select(F.col("id").alias("id2"), F.col("pos").alias("pos2"), F.col("n").alias("n2"), gram.alias("gram2"), *[F.col(m).alias(f"{m}2") for m in maps])
    cond = [F.col("gram") == F.col("gram2")]
    for what, k, x in (("length", length, "n"), ("position", position, "pos")):
        if what in bands and k is not None:
            own1, own2 = (F.floor(F.col(f"{x}{i}") / F.lit(k + 1)).cast("int") for i in (1, 2))
            a = a.withColumn(f"{what}1", own1)
            b = b.withColumn(f"{what}2", F.explode(F.sequence(own2 - 1, own2 + 1)))
            cond.append(F.col(f"{what}1") == F.col(f"{what}2"))
    if self_join:
        cond.append(F.col("id1") <= F.col("id2") if identity else F.col("id1") < F.col("id2"))
    if length is not None:
        cond.append(fl.length_cond(F.col("n1"), F.col("n2"), length))
    if position is not None:
        cond.append(fl.position_cond(F.col("pos1"), F.col("pos2"), position))
    if count:
        r1, r2 = F.col("repeats1"), F.col("repeats2")
        cond += [_unlike(m) <= 2 * count[0] * count[1] + r1 + r2 + 2 * r1 * r2 for m in maps[:2]]
    return a.join(with_strategy(b, strategy), cond).select("id1", "id2", "pos1", "pos2", "gram", "n1", "n2")


def candidates(left: DataFrame, right: DataFrame, k: int, q: int = 2, filters=ALL, measure: str = "pairs", strategy: str = "auto", self_join: bool = False, complete_short: bool = True, bands: tuple[str, ...] = ()) -> DataFrame:
    """Pairs of distinct strings that pass the chosen filters: (id1, id2, n1, n2, shared).

    Without the count filter a pair is a candidate if one gram of it meets the other
    conditions; the length filter alone is a join on lengths, and no filter at all is
    the cross product. Strings too short for the count filter to demand a gram are
    paired by length instead, unless ``complete_short`` is off.
    """
    chosen = frozenset(filters)
    if chosen - ALL:
        raise ValueError(f"unknown filters {sorted(chosen - ALL)}")
    length, position = (k if f in chosen else None for f in ("length", "position"))
    if not chosen:
        a = left.select(F.col("sid").alias("id1"), F.col("n").alias("n1"))
        b = right.select(F.col("sid").alias("id2"), F.col("n").alias("n2"))
        met = a.join(b, F.col("id1") < F.col("id2")) if self_join else a.crossJoin(b)
        return met.select(*fl.PAIR, F.lit(0).cast("long").alias("shared"))
    if chosen == {"length"}:
        return fl.length_pairs(left, right, k, self_join)
    counted = (q, k) if "count" in chosen else None
    g1, g2 = (signed_grams(x, q) if counted else gram_table(x, q, "sid") for x in (left, right))
    if measure == "bag" and position is None and "count" in chosen:
        b1 = gram_bag(left, q, "sid")
        shared = fl.bag_overlap(b1, b1 if self_join else gram_bag(right, q, "sid"), length, self_join)
    else:
        met = gram_matches(g1, g2, length, position, strategy, self_join, bands, count=counted)
        shared = fl.overlap(met, measure, k)
    if "count" in chosen:
        shared = fl.count_filter(shared, q, k)
    cutoff = bounds.short_cutoff(q, k)
    if not complete_short or cutoff < 0:
        return shared
    longer = shared.where(F.greatest("n1", "n2") > cutoff)
    return longer.unionByName(fl.short_pairs(left, right, k, cutoff, self_join))


def _unlike(m: str) -> Column:
    """How many bits of two maps differ."""
    return F.bit_count(F.col(f"{m}1").bitwiseXOR(F.col(f"{m}2")))


def _bit(x: Column, divisor: int) -> Column:
    return F.call_function("shiftleft", F.lit(1).cast("long"), F.pmod(F.shiftright(F.xxhash64(x), divisor), F.lit(64)).cast("int"))


def _map_of(xs: Column, divisor: int) -> Column:
    """A 64-bit map of which of these an array has."""
    return F.aggregate(xs, F.lit(0).cast("long"), lambda acc, x: acc.bitwiseOR(_bit(x, divisor)))


def letters(s: Column) -> Column:
    """A 64-bit map of which characters a string has. An edit takes at most one of them and brings at most one, so within k edits at most 2*k bits differ."""
    return F.aggregate(F.split(s, ""), F.lit(0).cast("long"), lambda acc, c: acc.bitwiseOR(_bit(c, 0)))


def signed_grams(strings: DataFrame, q: int) -> DataFrame:
    """(id, pos, gram, n, m0, m1, repeats, letters): the grams of each string with two 64-bit maps of which grams it has, how many of them repeat others, and its ``letters``."""
    before = [c for c in strings.columns if c == "before"]
    arrays = strings.where("s is not null").select(F.col("sid").alias("id"), "n", *before, letters(F.col("s")).alias("letters"), positional_grams(F.col("s"), q).alias("grams"))

    def bits(divisor: int):
        return F.aggregate("grams", F.lit(0).cast("long"), lambda acc, g: acc.bitwiseOR(_bit(g["gram"], divisor)))

    repeats = F.size("grams") - F.size(F.array_distinct(F.transform("grams", lambda g: g["gram"])))
    made = arrays.withColumns({"m0": bits(0), "m1": bits(32), "repeats": repeats})
    return made.select("id", "n", "m0", "m1", "repeats", "letters", *before, F.inline_outer("grams")).where("pos is not null")


#: Grams that occur so often are listed with their frequency, and as many such grams at most are.
FREQUENT, MOST_LISTED = 16, 1_000_000


def prefix_candidates(left: DataFrame, right: DataFrame, k: int, q: int = 2, self_join: bool = False) -> DataFrame:
    """Pairs of distinct strings that share one of their k*q + 1 rarest grams at near positions and lengths, and the short pairs.

    At most k*q grams of a string are lost to k edits. The first lost-free gram in the
    one order of frequency, gram and position follows only lost ones on both sides, so it is
    among the first k*q + 1 of both. Common grams, whose lists make the plain gram
    join quadratic, are joined only for strings that have few others.

    Any one order will do, so only frequent grams carry their frequency and all others
    count as equally rare. Of G grams at most G / T occur T times, so T is chosen for a list
    that may be broadcast; strings are dealt by id before they are cut into grams, and the
    gram table is never shuffled. The key of the join holds the band of the position too.

    A pair that meets must also have like gram maps: an edit loses at most q grams and
    gains as many, so within k edits at most 2*k*q bits of a map differ. The test is a bit
    count inside the join, as is the one of ``letters``, and the distance of those that pass it is tested there too: only
    pairs within k edits are shuffled. The strings join their few rarest grams after the ranking, where they lie.
    """
    sides = [left] if self_join else [left, right]
    total = sum(x.agg(F.coalesce(F.sum(F.col("n") + (q - 1)), F.lit(0))).first()[0] for x in sides)
    often = max(FREQUENT, total // MOST_LISTED + 1)
    every = reduce(DataFrame.unionByName, [gram_table(x, q, "sid").select("gram") for x in sides])
    order = F.broadcast(every.groupBy("gram").agg(F.count(F.lit(1)).alias("freq")).where(F.col("freq") >= often))
    dealt1 = left.repartition("sid")
    dealt2 = dealt1 if self_join else right.repartition("sid")
    rarest = Window.partitionBy("id").orderBy(F.coalesce("freq", F.lit(0)), "gram", "pos")
    own1, own2 = (F.floor(F.col(f"pos{i}") / F.lit(k + 1)).cast("int") for i in (1, 2))

    def prefix(dealt: DataFrame, i: int) -> DataFrame:
        ranked = signed_grams(dealt, q).join(order, "gram", "left").withColumn("rank", F.row_number().over(rarest)).where(F.col("rank") <= k * q + 1)
        ranked = ranked.join(dealt.select(F.col("sid").alias("id"), "s").hint("shuffle_hash"), "id")
        return ranked.select("gram", *[F.col(c).alias(f"{c}{i}") for c in ("id", "pos", "n", "m0", "m1", "letters", "s")])

    cond = [fl.length_cond(F.col("n1"), F.col("n2"), k), fl.position_cond(F.col("pos1"), F.col("pos2"), k)]
    if self_join:
        cond.append(F.col("id1") < F.col("id2"))
    cond += [*[_unlike(m) <= 2 * k * q for m in ("m0", "m1")], _unlike("letters") <= 2 * k, F.levenshtein("s1", "s2", k) >= 0]
    a, b = prefix(dealt1, 1).withColumn("band", own1), prefix(dealt2, 2).withColumn("band", F.explode(F.sequence(own2 - 1, own2 + 1)))
    met = reduce(DataFrame.where, cond, a.join(b, ["gram", "band"]))
    cutoff = bounds.short_cutoff(q, k)
    pairs = met.where(F.greatest("n1", "n2") > cutoff).select(*fl.PAIR).distinct().withColumn("shared", F.lit(0).cast("long"))
    return pairs.unionByName(fl.short_pairs(left, right, k, cutoff, self_join))


def verify(cands: DataFrame, left: DataFrame, right: DataFrame, k: int) -> DataFrame:
    """(id1, id2, s1, s2, dist) of the candidates within k edits; strings come in only here."""
    met = cands.select("id1", "id2").join(left.select(F.col("sid").alias("id1"), F.col("s").alias("s1")), "id1")
    met = met.join(right.select(F.col("sid").alias("id2"), F.col("s").alias("s2")), "id2")
    found = met.withColumn("dist", F.levenshtein("s1", "s2", k)).where("dist >= 0")
    return found.select("id1", "id2", "s1", "s2", "dist")


#: Ids of equal strings that travel as one array.
BLOCK = 512


def _blocks(m: DataFrame) -> DataFrame:
    """(sid, block, ids): the rows of each string in arrays of at most BLOCK ids."""
    nth = F.row_number().over(Window.partitionBy("sid").orderBy("id"))
    return m.withColumn("block", F.floor((nth - 1) / F.lit(BLOCK))).groupBy("sid", "block").agg(F.collect_list("id").alias("ids"))


def expand(found: DataFrame, m1: DataFrame, m2: DataFrame) -> DataFrame:
    """From pairs of distinct strings to pairs of rows.

    Only arrays of ids are shuffled. They are dealt by block, so that the copies of one string
    are multiplied out by many tasks, and what they are multiplied to goes nowhere."""
    a = _blocks(m1).select(F.col("sid").alias("id1"), F.col("block").alias("block1"), F.col("ids").alias("ids1"))
    b = _blocks(m2).select(F.col("sid").alias("id2"), F.col("block").alias("block2"), F.col("ids").alias("ids2"))
    met = found.join(a, "id1").join(b, "id2").repartition(_tasks(found), "id1", "id2", "block1", "block2")
    rest = [c for c in found.columns if c not in ("id1", "id2")]
    rows = met.select("ids2", *rest, F.explode("ids1").alias("id1"))
    return rows.select("id1", F.explode("ids2").alias("id2"), *rest)


def _least_tasks(df: DataFrame) -> int:
    return 4 * df.sparkSession.sparkContext.defaultParallelism


def _tasks(df: DataFrame) -> int:
    """Tasks for work that is large for its input, which adaptive execution would put into one."""
    return max(_least_tasks(df), int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))


#: Pairs of distinct strings, and bytes of the smaller side, up to which the nested loop is taken.
NESTED_PAIRS, NESTED_BYTES = 100_000_000, 16 << 20
#: Rows of the gram join for each gram up to which it is taken as it is, and strings that the estimate is made from.
SHORT_LISTS, SAMPLED = 4.0, 50_000


def _sizes(strings: DataFrame) -> tuple[int, int, int]:
    """Strings, characters and bytes of a side."""
    return tuple(strings.agg(F.count(F.lit(1)), F.coalesce(F.sum("n"), F.lit(0)), F.coalesce(F.sum(F.octet_length("s")), F.lit(0))).first())


def choice(left: DataFrame, right: DataFrame, q: int, self_join: bool = False) -> str:
    """nested, plain or prefix, for two sets of distinct strings.

    The built-in distance makes a nested loop of few strings cheaper than any gram plan. Beyond
    that the size of the plain gram join, estimated from gram frequencies, decides: where
    lists of grams are short it is taken as it is, else the rare-gram prefixes.
    """
    from nearstring.plans.tune import estimate_gram_join

    n1, chars1, bytes1 = _sizes(left)
    n2, chars2, bytes2 = (n1, chars1, bytes1) if self_join else _sizes(right)
    if n1 * n2 <= NESTED_PAIRS * (1 + self_join) and min(bytes1, bytes2) <= NESTED_BYTES:
        return "nested"
    share = min(1.0, SAMPLED / max(n1, n2))
    a, b = (x.select(F.col("sid").alias("id"), "s") for x in (left, right))
    joined = estimate_gram_join(a, b, q, share if share < 1 else None).first()[0] or 0
    return "plain" if joined <= SHORT_LISTS * (chars1 + chars2 + (q - 1) * (n1 + n2)) else "prefix"


def nested_pairs(left: DataFrame, right: DataFrame, k: int, self_join: bool = False) -> DataFrame:
    """(id1, id2, s1, s2, dist) of distinct strings within k edits by a nested loop; the smaller side, of at most NESTED_BYTES, goes to every task."""
    turned = not self_join and _sizes(left)[2] < _sizes(right)[2]
    a, b = (x.select(F.col("sid").alias(f"id{i}"), F.col("s").alias(f"s{i}"), F.col("n").alias(f"n{i}")) for i, x in ((1, left), (2, right)))
    tasks = 4 * left.sparkSession.sparkContext.defaultParallelism  # a nested loop has only its input's partitions to work in
    cond = fl.length_cond(F.col("n1"), F.col("n2"), k) & (F.levenshtein("s1", "s2", k) >= 0)
    cond = cond & (F.col("id1") < F.col("id2")) if self_join else cond
    met = F.broadcast(a).join(b.repartition(tasks), cond) if turned else a.repartition(tasks).join(F.broadcast(b), cond)
    return met.select("id1", "id2", "s1", "s2", F.levenshtein("s1", "s2", k).alias("dist"))


#: Rows of the right side that go to every task at once, and joined grams that one task counts.
SLICE_ROWS, TASK_MATCHES = 400_000, 4_000_000


def _slices(left: DataFrame, right: DataFrame, rows: Column, self_join: bool, slice_rows: int) -> Iterator[tuple[DataFrame, DataFrame]]:
    """The right side in parts of about ``slice_rows`` rows, ``rows`` of each string, by a hash of its id, each with the left side that it is to meet.

    In a self-join that is what lies in the part itself and those before it, so that no two parts meet twice:
    ``before`` of a left string says that it lies in an earlier part, else only the one of smaller id counts as left."""
    parts = max(1, math.ceil((right.agg(F.sum(rows)).first()[0] or 0) / slice_rows))
    part = F.pmod(F.xxhash64("sid"), F.lit(parts))
    for i in range(parts):
        own = left.withColumn("before", part < i)
        yield own.where(part <= i) if self_join else own, right.where(part == i)


def _met_once(self_join: bool) -> list[Column]:
    return [F.col("before") | (F.col("id1") < F.col("id2"))] if self_join else []


def _sided(strings: DataFrame, i: int) -> DataFrame:
    return strings.select(F.col("sid").alias(f"id{i}"), F.col("s").alias(f"s{i}"), F.col("n").alias(f"n{i}"), *[c for c in strings.columns if c == "before"])


FOUND = ["id1", "id2", "s1", "s2", "dist"]
#: Parts that a loop of a self-join is made in at least, once its strings are so many.
LOOP_PARTS, LOOP_STRINGS = 6, 20_000


def _tested(met: DataFrame, k: int) -> DataFrame:
    return met.withColumn("dist", F.levenshtein("s1", "s2", k)).where("dist >= 0").select(*FOUND)


def looped_pairs(left: DataFrame, right: DataFrame, k: int, self_join: bool = False, length: bool = False) -> DataFrame:
    """(id1, id2, s1, s2, dist) within k edits of all pairs, or of those of near ``length``; tested where they meet, so no pair is moved before. ``letters`` too unlike settle most distances."""
    tasks, parts, done, n = _least_tasks(left), [], [], right.count()
    slice_rows = min(SLICE_ROWS, math.ceil(n / LOOP_PARTS)) if self_join and n > LOOP_STRINGS else SLICE_ROWS
    for own, b in _slices(left, right, F.lit(1), self_join, slice_rows):
        a, b = (_sided(x, i).withColumn(f"letters{i}", letters(F.col(f"s{i}"))) for i, x in ((1, own), (2, b)))
        a = (a.withColumn("m", F.explode(F.sequence(F.col("n1") - k, F.col("n1") + k))) if length else a).repartition(tasks)
        cond = [F.col("m") == F.col("n2")] if length else []
        cond += [_unlike("letters") <= 2 * k, *_met_once(self_join)]
        # the right strings come in after the loop, which would unpack them for every pair
        met = a.join(F.broadcast(b.drop("s2")), reduce(lambda x, y: x & y, cond)).select("id1", "id2", "s1")
        parts.append(_tested(met.join(F.broadcast(b.select("id2", "s2")), "id2"), k))
        if len(parts) == LOOP_PARTS:
            done, parts = [*done, save(reduce(DataFrame.unionByName, parts), "looped")], []
    done += [save(reduce(DataFrame.unionByName, parts), "looped")] if parts else []
    found = reduce(DataFrame.unionByName, done)
    return _lower_first(found) if self_join else found


def _matches_met(left: DataFrame, right: DataFrame, k: int, q: int, near: list[str]) -> int:
    """About how many grams the join on gram and on each of ``near`` (pos, n) within k would join."""
    f1, f2 = (gram_table(x, q, "sid").groupBy("gram", *near).agg(F.count(F.lit(1)).alias(f"f{i}")) for i, x in ((1, left), (2, right)))
    return int((f1.join(f2, ["gram", *near]).agg(F.sum(F.col("f1").cast("double") * F.col("f2"))).first()[0] or 0) * (2 * k + 1) ** len(near))


def dealt_pairs(left: DataFrame, right: DataFrame, k: int, q: int = 2, filters=ALL, measure: str = "pairs", self_join: bool = False, complete_short: bool = True, residual: bool = False) -> DataFrame:
    """(id1, id2, s1, s2, dist) of the gram join with the chosen filters, tested; joined grams are never shuffled.

    The left strings are dealt by id before they are cut, slices of the right grams go to every task, and so all
    grams that a pair shares meet in one task, are counted there and, if enough, tested there. Position and length
    are looked up as keys at each place within k; with ``residual`` they are conditions after a join on gram alone.
    A key is a 64-bit hash, which can only add candidates. The count filter begins in the join: as many grams shared
    leave at most 2*k*q bits of two gram maps unlike (see ``prefix_candidates``), which few chance meetings have. The distance's own
    bound on ``letters`` is tested there under all filters. ``banded_bag`` is at most ``pairs``, so only pairs
    that pass with the latter are counted by it.

    With the position filter these bounds come first and the grams of a pair are counted side by side (``_aligned_pairs``), as
    a pair joins few grams at near positions; without it the grams are joined by key.
    """
    if "position" in frozenset(filters):
        found = _aligned_pairs(left, right, k, q, frozenset(filters), measure, self_join, complete_short, residual)
    else:
        found = _keyed_pairs(left, right, k, q, frozenset(filters), measure, self_join, complete_short, residual)
    found = _lower_first(found) if self_join else found
    cutoff = bounds.short_cutoff(q, k)
    if not complete_short or cutoff < 0:
        return found
    return found.unionByName(looped_pairs(left.where(F.col("n") <= cutoff), right.where(F.col("n") <= cutoff), k, self_join, True))


def _aligned_pairs(left: DataFrame, right: DataFrame, k: int, q: int, chosen: frozenset, measure: str, self_join: bool, complete_short: bool, residual: bool) -> DataFrame:
    """(id1, id2, s1, s2, dist) of the gram join with the position filter; the grams of a pair are counted where its strings meet.

    A gram is eight bytes there and no row, so slices are five times as large."""
    counted, cutoff, parts = "count" in chosen, bounds.short_cutoff(q, k), []
    names, most = (["m0", "m1", "letters"], [2 * k * q, 2 * k * q, 2 * k]) if counted else (["letters"], [2 * k])
    grams = F.transform(positional_grams(F.col("s"), q), lambda g: g["gram"])
    maps = {"m0": _map_of(grams, 0), "m1": _map_of(grams, 32), "letters": letters(F.col("s"))}
    l = save(coded(left, q, [maps[m] for m in names], names), "coded")
    r = l if self_join else save(coded(right, q, [maps[m] for m in names], names), "coded")
    for own, b in _slices(l, r, F.size("codes"), self_join, 5 * SLICE_ROWS):
        own = own.repartition(_least_tasks(left), "sid")
        met = met_pairs(own, b, names, most, k, "length" in chosen, residual, q - 1 - k * q if counted else None, cutoff if complete_short else -1, self_join)
        sized = met.withColumns({f"n{i}": F.char_length(f"s{i}") for i in (1, 2)})
        parts.append(save(_tested(_measured(sized, k, q, measure, chosen), k), "dealt"))
        met._sent.destroy()
    return reduce(DataFrame.unionByName, parts)


def _keyed_pairs(left: DataFrame, right: DataFrame, k: int, q: int, chosen: frozenset, measure: str, self_join: bool, complete_short: bool, residual: bool) -> DataFrame:
    """(id1, id2, s1, s2, dist) of the gram join by keys."""
    near = [c for f, c in (("position", "pos"), ("length", "n")) if f in chosen]
    bag = measure == "bag" and "position" not in chosen
    maps = ["letters"] + (["m0", "m1"] if "count" in chosen else [])
    cutoff, tasks, parts = bounds.short_cutoff(q, k), 0, []
    for own, b in _slices(left, right, F.col("n") + (q - 1), self_join, SLICE_ROWS):
        tasks = tasks or min(max(_least_tasks(left), math.ceil(_matches_met(left, b, k, q, near) / TASK_MATCHES)), 2000)
        own = own.repartition(tasks, "sid")
        g1, g2 = (signed_grams(x, q) for x in (own, b))
        if bag:
            g1, g2 = (g.groupBy("id", "n", *maps, *left_only, "gram").agg(F.count(F.lit(1)).alias("c")) for g, left_only in ((g1, ["before"]), (g2, [])))
        g1, g2 = (g.withColumn("gram", F.xxhash64("gram")).withColumnsRenamed({c: f"{c}{i}" for c in g.columns if c not in ("gram", "before")}) for i, g in ((1, g1), (2, g2)))
        keys1, keys2 = [F.col("gram")], [F.col("gram")]
        for c in [] if residual else near:
            g1 = g1.withColumn(f"near_{c}", F.explode(F.sequence(F.col(f"{c}1") - k, F.col(f"{c}1") + k)))
            keys1, keys2 = [*keys1, F.col(f"near_{c}")], [*keys2, F.col(f"{c}2")]
        keep = ["id", "n"] + (["pos"] if residual and "pos" in near else []) + (["c"] if bag else []) + maps
        g1 = g1.select(F.xxhash64(*keys1).alias("key1"), "before", *[f"{c}1" for c in keep])
        g2 = g2.select(F.xxhash64(*keys2).alias("key2"), *[f"{c}2" for c in keep])
        cond = [F.col("key1") == F.col("key2"), _unlike("letters") <= 2 * k, *_met_once(self_join)]
        if residual:
            cond += [F.abs(F.col(f"{c}1") - F.col(f"{c}2")) <= k for c in near]
        cond += [_unlike(m) <= 2 * k * q for m in maps[1:]]
        met = g1.join(F.broadcast(g2), cond).groupBy(*fl.PAIR)
        shared = met.agg((F.sum(F.least("c1", "c2")) if bag else F.count(F.lit(1))).alias("shared"))
        shared = fl.count_filter(shared, q, k) if "count" in chosen else shared
        shared = shared.where(F.greatest("n1", "n2") > cutoff) if complete_short and cutoff >= 0 else shared
        strings1 = _sided(own, 1).drop("n1", "before").hint("shuffle_hash")
        met = shared.join(F.broadcast(_sided(b, 2).drop("n2")), "id2").join(strings1, "id1")
        parts.append(save(_tested(_measured(met, k, q, measure, chosen), k), "dealt"))
    return reduce(DataFrame.unionByName, parts)


def _measured(met: DataFrame, k: int, q: int, measure: str, chosen: frozenset) -> DataFrame:
    """The pairs that pass the count filter by a measure that one count of joined grams does not give."""
    if "count" not in chosen or measure == "pairs" or measure == "bag" and "position" not in chosen:
        return met
    with_grams = met.withColumns({f"g{i}": positional_grams(F.col(f"s{i}"), q) for i in (1, 2)})

    def of(gram):
        a, b = (F.transform(F.filter(g, lambda x: x["gram"] == gram), lambda x: x["pos"]) for g in ("g1", "g2"))
        return (F.least(F.size(a), F.size(b)) if measure == "bag" else fl._matching(a, b, k)).cast("long")

    shared = F.aggregate(F.array_distinct(F.transform("g1", lambda x: x["gram"])), F.lit(0).cast("long"), lambda n, gram: n + of(gram))
    return fl.count_filter(with_grams.withColumn("shared", shared), q, k).drop("g1", "g2", "shared")


def useful_bands(strings: DataFrame, k: int) -> tuple[str, ...]:
    """The bands that shorten lists by more than the three copies of a row that each costs: of length where lengths spread, of position where strings are long."""
    mean, spread = strings.agg(F.avg("n"), F.stddev_pop("n")).first()
    return tuple(name for name, x, least in (("length", spread, 3), ("position", mean, 8)) if x and x > least * (k + 1))


def _found(left, right, k, q, filters, measure, strategy, self_join, complete_short, bands) -> DataFrame:
    """``auto``: as ``choice`` says where all filters and the completion are on, else the gram plan; ``grams``: the gram plan with near places looked up; ``plain`` and ``broadcast``: with them as conditions."""
    if frozenset(filters) - ALL:
        raise ValueError(f"unknown filters {sorted(frozenset(filters) - ALL)}")
    plain = frozenset(filters) == ALL and measure == "pairs" and complete_short
    if strategy == "auto":
        strategy = choice(left, right, q, self_join) if plain else "grams"
    if strategy == "nested":
        return nested_pairs(left, right, k, self_join)
    if strategy in ("grams", "plain", "broadcast") and not bands:
        if not frozenset(filters) & {"count", "position"}:
            return looped_pairs(left, right, k, self_join, "length" in filters)
        return dealt_pairs(left, right, k, q, filters, measure, self_join, complete_short, strategy != "grams")
    if strategy in ("grams", "plain"):
        strategy = "auto"
    if strategy == "prefix":
        return verify(prefix_candidates(left, right, k, q, self_join), left, right, k)
    return verify(candidates(left, right, k, q, filters, measure, strategy, self_join, complete_short, bands), left, right, k)


def approx_join(left: DataFrame, right: DataFrame, k: int, q: int = 2, filters=ALL, measure: str = "pairs", strategy: str = "auto", how: str = "inner", complete_short: bool = True, bands: tuple[str, ...] = ()) -> DataFrame:
    """All pairs of rows (id, s) of two relations within k edits: (id1, id2, s1, s2, dist).

    ``how`` is inner, left, left_semi or left_anti; the last two give rows of left.
    ``strategy``: auto, as ``choice`` decides; nested, a loop for few strings; plain, the gram join
    as it is; grams, with banded keys; prefix, the join of rare grams alone,
    which is the one for large relations; or a hint for the plain gram join: broadcast, hash,
    merge, nl, probe. ``measure`` and ``filters`` as in ``candidates``.
    """
    if k == 0:
        a, b = left.select(F.col("id").alias("id1"), F.col("s").alias("s1")), right.select(F.col("id").alias("id2"), F.col("s").alias("s2"))
        pairs = a.join(b, F.col("s1") == F.col("s2")).select("id1", "id2", "s1", "s2", F.lit(0).alias("dist"))
    else:
        rows1, rows2 = stored(left), stored(right)
        l, r = save(distinct_strings(rows1), "strings"), save(distinct_strings(rows2), "strings")
        found = _found(l, r, k, q, filters, measure, strategy, False, complete_short, bands)
        if how in ("left_semi", "left_anti"):
            hit = members(rows1, l).join(found.select(F.col("id1").alias("sid")).distinct(), "sid").select("id")
            return left.join(hit, "id", how)
        pairs = expand(found, members(rows1, l), members(rows2, r))
    if how == "inner":
        return pairs
    if how == "left":
        base = left.select(F.col("id").alias("id1"), F.col("s").alias("s1"))
        return base.join(pairs.drop("s1"), "id1", "left").select("id1", "id2", "s1", "s2", "dist")
    if how in ("left_semi", "left_anti"):
        return left.join(pairs.select(F.col("id1").alias("id")).distinct(), "id", how)
    raise ValueError(f"unknown join type {how}")


def approx_self_join(rel: DataFrame, k: int, q: int = 2, self_pairs: str = "unordered", filters=ALL, measure: str = "pairs", strategy: str = "auto", complete_short: bool = True, bands: tuple[str, ...] = (), expanded: bool = True, strings: DataFrame | None = None) -> DataFrame:
    """Pairs of rows of one relation within k edits.

    ``unordered``: each once, id1 < id2; ``ordered``: both ways; ``with_identity``: every row with
    itself too. ``expanded=False`` gives pairs of distinct strings, each named by its
    smallest id, which for much repeated strings is the smaller and sufficient answer.
    ``strings``: the saved ``distinct_strings`` of the relation, if there are any.
    """
    if strings is None:
        rel = stored(rel)
        strings = save(distinct_strings(rel), "strings")
    found = _found(strings, strings, k, q, filters, measure, strategy, True, complete_short, bands) if k else None
    if not expanded:
        return found if found is not None else strings.limit(0).select(F.col("sid").alias("id1"), F.col("sid").alias("id2"), F.col("s").alias("s1"), F.col("s").alias("s2"), F.lit(0).alias("dist"))
    pairs = expanded_self(rel, strings, found)
    if self_pairs == "unordered":
        return pairs
    both = pairs.unionByName(pairs.select(F.col("id2").alias("id1"), F.col("id1").alias("id2"), F.col("s2").alias("s1"), F.col("s1").alias("s2"), "dist"))
    if self_pairs == "ordered":
        return both
    if self_pairs == "with_identity":
        own = rel.where("s is not null")
        return both.unionByName(own.select(F.col("id").alias("id1"), F.col("id").alias("id2"), F.col("s").alias("s1"), F.col("s").alias("s2"), F.lit(0).alias("dist")))
    raise ValueError(f"unknown self_pairs {self_pairs}")


def expanded_self(rel: DataFrame, strings: DataFrame, found: DataFrame | None) -> DataFrame:
    """From pairs of distinct strings to pairs of rows, the smaller id first, pairs of equal rows included."""
    m = members(rel, strings)
    again = strings.where("copies > 1")
    m_again = m.join(again.select("sid"), "sid", "left_semi")
    same = again.select(F.col("sid").alias("id1"), F.col("sid").alias("id2"), F.col("s").alias("s1"), F.col("s").alias("s2"), F.lit(0).alias("dist"))
    same = expand(same, m_again, m_again).where("id1 < id2")
    return same if found is None else _lower_first(expand(found, m, m)).unionByName(same)


def link_counts(rel: DataFrame, k: int, q: int = 2, strategy: str = "auto") -> DataFrame:
    """(id, class_id, n_links) of every row with a string: the smallest id of its string, and how many other rows are within k edits.

    Pairs are made between classes of equal strings alone, so n copies give n rows, not n squared."""
    strings = distinct_strings(rel)
    m = members(rel, strings)
    own = strings.select("sid", (F.col("copies") - 1).alias("links"))
    if k:
        found = _found(strings, strings, k, q, ALL, "pairs", strategy, True, True, ()).select("id1", "id2")
        both = found.union(found.select("id2", "id1"))
        far = both.join(strings.select(F.col("sid").alias("id2"), "copies"), "id2").select(F.col("id1").alias("sid"), F.col("copies").alias("links"))
        own = own.unionByName(far)
    return m.join(own.groupBy("sid").agg(F.sum("links").alias("n_links")), "sid").select("id", F.col("sid").alias("class_id"), "n_links")


def _lower_first(pairs: DataFrame) -> DataFrame:
    turned = F.col("id1") > F.col("id2")
    pick = lambda a, b: F.when(turned, F.col(b)).otherwise(F.col(a))
    return pairs.select(pick("id1", "id2").alias("id1"), pick("id2", "id1").alias("id2"), pick("s1", "s2").alias("s1"), pick("s2", "s1").alias("s2"), "dist")


def approx_select(rel: DataFrame, probe: str, k: int) -> DataFrame:
    """Rows within k edits of one given string: a filter by length and distance, which no join can beat for a single string."""
    s = F.col("s")
    near = rel.where(F.char_length(s).between(len(probe) - k, len(probe) + k))
    return near.withColumn("dist", F.levenshtein(s, F.lit(probe), k)).where("dist >= 0")


def approx_lookup(few: DataFrame, many: DataFrame, k: int, q: int = 2, most_probes: int = 100_000) -> DataFrame:
    """A few strings against a large relation: the grams of the few, counted to be few, go to every task, and the large side is not shuffled for the gram join."""
    if few.limit(most_probes + 1).count() > most_probes:
        return approx_join(few, many, k, q)
    turned = approx_join(many, few, k, q, strategy="probe")
    return turned.select(F.col("id2").alias("id1"), F.col("id1").alias("id2"), F.col("s2").alias("s1"), F.col("s1").alias("s2"), "dist")


def top_matches(pairs: DataFrame, n: int = 1) -> DataFrame:
    """The n nearest matches of each left row, ties by id2."""
    nearest = Window.partitionBy("id1").orderBy("dist", "id2")
    return pairs.withColumn("rank", F.row_number().over(nearest)).where(F.col("rank") <= n)
