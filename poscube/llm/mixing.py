"""Mixing of sources to target weights by weighted fair queueing.

Every source is a queue. Its documents are shuffled by a hash, served again from the start
when the queue ran out (`max_passes` times at most), and each service gets the virtual finish
time (tokens of the source served so far) / (target of the source). The services in order of finish
time are the mix; it ends before the service that would pass the total budget.

Targets fill by weight: the budget is `share` of all tokens, no target exceeds `max_passes` times its source, and
what is cut there goes to the other sources by weight.

Cumulative sums never gather a source in one task: hash order is cut into about sqrt(rows) stretches,
sums of stretches are added up first, and windows run inside (source, stretch). The end of the mix is found in the same way, in slices of finish time
that are cut again until one holds few services. Unpartitioned windows only see one row for each source or slice.

Defined cases: null text has size 0; rows of size 0 cost nothing and are served in each pass their position allows, those of a source without any token at times spread by
their hash; a null source is a source of its own, last in order; repeated rows are served one by one; ties of the hash are broken by doc_id; an empty table gives no rows; other
columns, whatever their names, are kept in `mix`.
"""

from __future__ import annotations

import math
from collections.abc import Sequence
from typing import NamedTuple

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import WORD, cut, staged, text_or_empty

WEIGHTS, SHARE, MAX_PASSES = (3, 1, 2), 1.5, 2
#: Services of one slice that are sorted in one task, if more slices can tell them apart; rounds of slicing at most.
SORTED_AT_ONCE, ROUNDS = 200_000, 6
#: Rows of small tables that are broadcast at most.
BROADCAST_ROWS = 100_000


def size_of(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def _source_key() -> list[Column]:
    """Two columns that stand for the source without nulls, in code-point order with null last."""
    return [F.col("source").isNull().alias("no_source"), F.coalesce(F.col("source"), F.lit("")).alias("source_text")]


def targets(sizes: DataFrame, weights: Sequence[int] = WEIGHTS, share: float = SHARE, max_passes: int = MAX_PASSES) -> DataFrame:
    """Adds weight and target to a table of one row per source (no_source, source_text, source_size).

    The water level rises until the budget is spent: sources sorted by cap / weight are full up to some
    rank, and the first rank at which the level over the rest stays below the next cap gives the level.
    """
    order = W.orderBy("no_source", "source_text")
    cycle = F.element_at(F.array(*[F.lit(int(w)) for w in weights]), F.pmod(F.row_number().over(order) - 1, F.lit(len(weights))).cast("int") + 1)
    rows = sizes.withColumn("weight", cycle).withColumn("cap", F.col("source_size") * F.lit(int(max_passes)))
    by_ratio = W.orderBy(F.col("cap") / F.col("weight"), "no_source", "source_text")
    every = W.partitionBy()
    before = by_ratio.rowsBetween(W.unboundedPreceding, -1)
    rows = rows.withColumn("level", (F.sum("source_size").over(every) * F.lit(float(share)) - F.coalesce(F.sum("cap").over(before), F.lit(0))) / (F.sum("weight").over(every) - F.coalesce(F.sum("weight").over(before), F.lit(0))))
    level = F.min(F.when(F.col("level") <= F.col("cap") / F.col("weight"), F.struct("full", "level"))).over(every)["level"]
    rows = rows.withColumn("full", F.row_number().over(by_ratio)).withColumn("level", level)
    return rows.withColumn("target", F.coalesce(F.least(F.col("cap").cast("double"), F.col("level") * F.col("weight")), F.col("cap").cast("double"))).drop("cap", "level", "full")


def _stretch(rank: Column, stretches: int) -> Column:
    """The stretch of a hash rank (two hexadecimal digits short of 32 bits and up), in rank order."""
    return F.floor(F.conv(F.substring(rank, 1, 8), 16, 10).cast("long") * F.lit(stretches) / F.lit(2**32)).cast("long")


def _served(sized: DataFrame, weights: Sequence[int], share: float, max_passes: int) -> tuple[DataFrame, float]:
    """sized (doc_id, no_source, source_text, size, rank, ..) with source_size, target and `done`, the tokens of its source up to and with it in one pass; and the budget."""
    groups = sized.groupBy("no_source", "source_text").agg(F.sum("size").alias("source_size"), F.count(F.lit(1)).alias("rows"))
    goals = cut(targets(groups, weights, share, max_passes))
    totals = goals.agg(F.sum("target").alias("budget"), F.sum("rows").alias("rows")).first()
    stretches = max(1, math.isqrt(totals["rows"] or 0))
    placed = sized.withColumn("stretch", _stretch(F.col("rank"), stretches))
    sums = placed.groupBy("no_source", "source_text", "stretch").agg(F.sum("size").alias("part"))
    along = W.partitionBy("no_source", "source_text").orderBy("stretch")
    offsets = cut(sums.withColumn("offset", F.sum("part").over(along) - F.col("part")).join(F.broadcast(goals) if goals.count() <= BROADCAST_ROWS else goals, ["no_source", "source_text"]).drop("part", "rows"))
    inside = W.partitionBy("no_source", "source_text", "stretch").orderBy("rank", "doc_id", "size").rowsBetween(W.unboundedPreceding, 0)
    done = placed.withColumn("inside", F.sum("size").over(inside)).join(offsets, ["no_source", "source_text", "stretch"]).withColumn("done", F.col("inside") + F.col("offset"))
    return done.drop("inside", "offset", "stretch"), float(totals["budget"] or 0)


def _finish(number: Column) -> Column:
    """Finish time of a document's service in the pass of that number (0, 1, ..)."""
    spread = (number + F.conv(F.substring("rank", 1, 8), 16, 10).cast("long") / F.lit(2.0**32)).cast("double")
    return F.coalesce((F.col("done") + number * F.col("source_size")) / F.nullif(F.col("target"), F.lit(0.0)), spread)


class _End(NamedTuple):
    """Place of the last service in the order of the mix."""

    finish: float
    rank: str
    number: int


def _cut_off(services: DataFrame, budget: float, slices: int) -> _End | None:
    """The last service within the budget; None if no document has a size.

    Services of size 0 move no sum and are left out. Sums over slices of finish time find the slice in which the budget ends, which is sliced again while it holds many
    services; those that are left are sorted.
    """
    services = services.filter("size > 0")
    top = services.agg(F.max("finish").alias("m")).first()["m"]
    if top is None:
        return None
    low, width, before, last = 0.0, top, 0, _End(-1.0, "", 0)
    place = F.struct("finish", "rank", "pass")
    for _ in range(ROUNDS):
        number = F.least(F.floor((F.col("finish") - F.lit(low)) / F.lit(width / slices)).cast("long"), F.lit(slices - 1))
        sums = cut(services.groupBy(number.alias("slice")).agg(F.sum("size").alias("part"), F.count(F.lit(1)).alias("rows"), F.max(place).alias("last")))
        first = sums.withColumn("upto", F.sum("part").over(W.orderBy("slice")) + F.lit(before)).filter(F.col("upto") > budget).orderBy("slice").limit(1).first()
        if first is None:  # the budget covers all services
            return _End(math.inf, "", 0)
        earlier = sums.filter(F.col("slice") < first["slice"]).agg(F.max("last").alias("m")).first()["m"]
        last = _End(*earlier) if earlier else last
        services, before = services.filter(number == first["slice"]), first["upto"] - first["part"]
        low, width = low + first["slice"] * (width / slices), width / slices
        if first["rows"] <= SORTED_AT_ONCE or width <= 1e-12 * top:
            break
    running = services.withColumn("upto", F.sum("size").over(W.orderBy("finish", "rank", "pass", "doc_id").rowsBetween(W.unboundedPreceding, 0)) + F.lit(before))
    found = running.filter(F.col("upto") <= budget).agg(F.max(place).alias("m")).first()["m"]
    return _End(*found) if found else last


def _prepared(docs: DataFrame) -> DataFrame:
    rank = F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary"))
    return docs.select("doc_id", *_source_key(), size_of(text_or_empty()).alias("size"), rank.alias("rank"))


def _within(end: _End | None, finish: Column, number: Column) -> Column:
    if end is None:
        return F.lit(True)  # without a token in the table everything is served
    here = (F.col("rank") < end.rank) | ((F.col("rank") == end.rank) & (number <= end.number))
    return (finish < F.lit(end.finish)) | ((finish == F.lit(end.finish)) & here)


def _allocated(docs: DataFrame, weights: Sequence[int], share: float, max_passes: int) -> tuple[DataFrame, _End | None]:
    """Rows of documents with source_size, target and done; the end of the mix."""
    done, budget = _served(cut(_prepared(docs)), weights, share, max_passes)
    done = cut(done)
    services = done.withColumn("pass", F.explode(F.sequence(F.lit(0), F.lit(max_passes - 1)))).withColumn("finish", _finish(F.col("pass")))
    return done, _cut_off(services, budget, max(2, math.isqrt(done.count())))


def allocation(docs: DataFrame, weights: Sequence[int] = WEIGHTS, share: float = SHARE, max_passes: int = MAX_PASSES) -> DataFrame:
    """One row per document: doc_id, source, size, source_size, weight, target, passes, taken."""
    done, end = _allocated(docs, weights, share, max_passes)
    passes = sum((_within(end, _finish(F.lit(p)), F.lit(p)).cast("int") for p in range(max_passes)), F.lit(0))
    source = F.when(F.col("no_source"), F.lit(None)).otherwise(F.col("source_text"))
    return done.select("doc_id", source.alias("source"), "size", "source_size", "weight", "target", passes.cast("int").alias("passes")).withColumn("taken", (F.col("size") * F.col("passes")).cast("long"))


_MINE = "_mix_"


def mix(docs: DataFrame, weights: Sequence[int] = WEIGHTS, share: float = SHARE, max_passes: int = MAX_PASSES) -> DataFrame:
    """The mix itself: the columns of docs, one row per service, range-sorted by finish time.

    Rows of one doc_id, source and size are copies: their services are dealt to them in turn. Where not all of them get the same number, which only happens to those that stand
    astride the end of the mix, they are numbered to find those that get one more.
    """
    names = docs.columns
    done, end = _allocated(docs, weights, share, max_passes)
    number = [_within(end, _finish(F.lit(p)), F.lit(p)).cast("int") for p in range(max_passes)]
    key = ["doc_id", "no_source", "source_text", "size"]
    finish = F.array(*[_finish(F.lit(p)) for p in range(max_passes)])
    copies = done.withColumn("times", sum(number, F.lit(0))).withColumn("finish", finish).groupBy(*key, "rank").agg(F.count(F.lit(1)).alias("rows"), F.sum("times").alias("times"), F.min("finish").alias("finish"))
    shares = cut(copies.filter("times > 0").select(*[F.col(k).alias(_MINE + k) for k in key], F.col("rank").alias(_MINE + "rank"), F.floor(F.col("times") / F.col("rows")).cast("int").alias(_MINE + "all"), (F.col("times") % F.col("rows")).cast("long").alias(_MINE + "some"), F.col("finish").alias(_MINE + "finish")))
    uneven = shares.filter(F.col(_MINE + "some") > 0).select(*[_MINE + k for k in key])
    own = docs.withColumns({_MINE + "d": F.col("doc_id"), _MINE + "n": F.col("source").isNull(), _MINE + "t": F.coalesce(F.col("source"), F.lit("")), _MINE + "s": size_of(text_or_empty())})
    same = own[_MINE + "d"].eqNullSafe(shares[_MINE + "doc_id"]) & (own[_MINE + "n"] == shares[_MINE + "no_source"]) & (own[_MINE + "t"] == shares[_MINE + "source_text"]) & (own[_MINE + "s"] == shares[_MINE + "size"])
    served = own.join(shares, same).withColumn(_MINE + "times", F.col(_MINE + "all"))
    if uneven.count():
        numbers = _numbered(own, uneven)
        split = own[_MINE + "d"].eqNullSafe(uneven[_MINE + "doc_id"]) & (own[_MINE + "n"] == uneven[_MINE + "no_source"]) & (own[_MINE + "t"] == uneven[_MINE + "source_text"]) & (own[_MINE + "s"] == uneven[_MINE + "size"])
        even = own.join(F.broadcast(uneven), split, "left_anti")
        served = even.join(shares, same).withColumn(_MINE + "times", F.col(_MINE + "all")).select(*names, _MINE + "times", _MINE + "finish", _MINE + "rank")
        again = numbers[_MINE + "d"].eqNullSafe(shares[_MINE + "doc_id"]) & (numbers[_MINE + "n"] == shares[_MINE + "no_source"]) & (numbers[_MINE + "t"] == shares[_MINE + "source_text"]) & (numbers[_MINE + "s"] == shares[_MINE + "size"])
        more = numbers.join(F.broadcast(shares.filter(F.col(_MINE + "some") > 0)), again).withColumn(_MINE + "times", F.col(_MINE + "all") + (F.col(_MINE + "copy") <= F.col(_MINE + "some")).cast("int"))
        served = served.union(more.select(*names, _MINE + "times", _MINE + "finish", _MINE + "rank"))
    each = served.filter(F.col(_MINE + "times") > 0).withColumn(_MINE + "pass", F.explode(F.sequence(F.lit(0), F.col(_MINE + "times") - 1)))
    return each.orderBy(F.get(F.col(_MINE + "finish"), F.col(_MINE + "pass")), _MINE + "rank", _MINE + "pass").select(*names)


def _numbered(own: DataFrame, uneven: DataFrame) -> DataFrame:
    """The rows of uneven copies, numbered from 1 in the column copy.

    There are two keys for each source at most, but one may hold very many rows: they are numbered inside the partitions they were found in, and the numbers of those before are added.
    """
    split = own[_MINE + "d"].eqNullSafe(uneven[_MINE + "doc_id"]) & (own[_MINE + "n"] == uneven[_MINE + "no_source"]) & (own[_MINE + "t"] == uneven[_MINE + "source_text"]) & (own[_MINE + "s"] == uneven[_MINE + "size"])
    key = [_MINE + k for k in ("d", "n", "t", "s")]
    rows = staged(own.join(F.broadcast(uneven), split, "left_semi").withColumn(_MINE + "part", F.spark_partition_id()))
    counts = rows.groupBy(*key, _MINE + "part").agg(F.count(F.lit(1)).alias(_MINE + "k"))
    along = W.partitionBy(*key).orderBy(_MINE + "part")
    before = counts.withColumn(_MINE + "before", F.sum(_MINE + "k").over(along) - F.col(_MINE + "k")).drop(_MINE + "k")
    before = cut(before.select(*[F.col(c).alias(c + "2") for c in [*key, _MINE + "part"]], _MINE + "before"))
    inside = rows.withColumn(_MINE + "nth", F.row_number().over(W.partitionBy(*key, _MINE + "part").orderBy(F.lit(1))))
    on = [inside[c].eqNullSafe(before[c + "2"]) for c in [*key, _MINE + "part"]]
    joined = inside.join(F.broadcast(before) if before.count() <= BROADCAST_ROWS else before, on)
    return joined.withColumn(_MINE + "copy", F.col(_MINE + "nth") + F.col(_MINE + "before"))
