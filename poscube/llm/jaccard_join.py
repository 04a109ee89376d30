"""N-gram Jaccard join with grouped prefixes, and the components of its links.

Two documents link when their sets of word shingles have a Jaccard similarity of at least 4/5.

1.  Documents with equal sets form a class, stood for by its least doc_id.
2.  Sets are ordered by one total order, frequent shingles last. Of n shingles the first n - ceil(4n/5) + 1 are the
    prefix: two similar sets share a shingle of their prefixes. Classes of equal size and equal prefix collapse into a group, and only groups enter the join.
3.  Only shingles in the prefixes of two groups or more are kept.
4.  In some rounds each shingle pairs its groups with a few hubs (central ones and random ones), and each group its members with a few of them; the pairs that
    verify are links, and their components are found. These rounds are linear in the input and settle most families of near copies.
5.  The full join then pairs the groups that are not yet in one component under the bounds on size, position and number of common prefix shingles, expands the group pairs to members that are not either and verifies them. Pairs inside one component are already connected, so
    no component is missed.

Which shingles count as frequent only changes the order, never the result: at most MAX_FREQUENT shingles that repeat often are
put last. Shingles and sets are compared by 64- and 128-bit hashes.

Defined cases: null and empty texts have no shingles, link with nothing and are their own component; rows of one doc_id are one
vertex; a row without doc_id links through an equal text only and else has a null component; very long texts are taken whole; an empty table gives no rows; other columns are
dropped in `linked` and kept in `one_of_each`.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import WORD, cut, scratch, small_batches, staged, tidied
from .components import components
from .shingles import _mixed, shingle_sets

#: Rounds of hubs, and hubs of each shingle in a round.
ROUNDS, HUBS = 1, 6
#: Numbers of documents that are broadcast at most; more are joined by a shuffle.
BROADCAST_IDS = 500_000
#: A shingle is frequent if so many documents hold it, as far as they are seen together in stretches of documents.
FREQUENT, MAX_FREQUENT = 6, 200_000
#: Shingles that a worker counts together, and parts into which the documents of one class are dealt.
_GATHER, _PARTS = 1 << 19, 8
_U = np.uint64


def _repeated(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(shingle, documents) of the shingles that repeat in a stretch of documents."""

    def counted(sets: list[np.ndarray]) -> pa.RecordBatch:
        values, counts = np.unique(np.concatenate(sets), return_counts=True)
        often = counts >= 2
        return pa.RecordBatch.from_arrays([pa.array(values[often].view(np.int64)), pa.array(counts[often])], ["shingle", "docs"])

    held, size = [], 0
    for batch in batches:
        for _, own in shingle_sets(batch.column(0)):
            held.append(own)
            size += len(own)
            if size >= _GATHER:
                yield counted(held)
                held, size = [], 0
    if held:
        yield counted(held)


def frequent_shingles(docs: DataFrame) -> np.ndarray:
    """The frequent shingles, least frequent first; MAX_FREQUENT of them at most."""
    counts = docs.select("text").mapInArrow(tidied(_repeated), "shingle long, docs long").groupBy("shingle").agg(F.sum("docs").alias("docs")).filter(F.col("docs") >= FREQUENT)
    with small_batches(docs.sparkSession):
        rows = counts.orderBy(F.desc("docs"), "shingle").limit(MAX_FREQUENT).collect()
    return np.array([r["shingle"] for r in reversed(rows)], np.int64).view(_U)


def prefix_length(n: int) -> int:
    return n - (4 * n + 4) // 5 + 1


def _described(docs: DataFrame) -> DataFrame:
    """Per row: doc_id, row (unique), n, f1, f2 (hashes of the set), prefix_hash and prefix."""
    common = frequent_shingles(docs)
    shared = docs.sparkSession.sparkContext.broadcast(common)

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        context = TaskContext.get()
        row = (context.partitionId() if context else 0) << 40
        last = shared.value
        order = np.argsort(last)
        ranked = last[order]
        for batch in batches:
            n, f1, f2, key, sizes, prefixes = [], [], [], [], [], []
            for _, own in shingle_sets(batch.column(1)):
                n.append(len(own))
                f1.append(_mixed(own ^ _U(0x51AB)).sum(dtype=_U))
                f2.append(np.bitwise_xor.reduce(_mixed(own + _U(0xC0FFEE))) if len(own) else _U(0))
                prefix = own[:0]
                if len(own):
                    k = prefix_length(len(own))
                    if len(ranked):
                        at = np.searchsorted(ranked, own)
                        at[at == len(ranked)] = 0
                        often = ranked[at] == own
                        rare = own[~often]
                        prefix = rare[:k] if len(rare) >= k else np.concatenate([rare, last[np.sort(order[at[often]])]])[:k]
                    else:
                        prefix = own[:k]
                key.append(_mixed(prefix + _U(0xABCDEF)).sum(dtype=_U))
                sizes.append(len(prefix))
                prefixes.append(prefix)
            offsets = np.concatenate([[0], np.cumsum(sizes)]).astype(np.int32)
            values = np.concatenate(prefixes) if prefixes else np.empty(0, _U)
            long = lambda x: pa.array(np.array(x, _U).view(np.int64))
            yield pa.RecordBatch.from_arrays(
                [batch.column(0).cast(pa.int64()), pa.array(np.arange(row, row + len(n), dtype=np.int64)), pa.array(n, pa.int32()), long(f1), long(f2), long(key), pa.ListArray.from_arrays(pa.array(offsets), pa.array(values.view(np.int64)))],
                ["doc_id", "row", "n", "f1", "f2", "prefix_hash", "prefix"],
            )
            row += len(n)

    return staged(docs.select("doc_id", "text").mapInArrow(tidied(each), "doc_id long, row long, n int, f1 long, f2 long, prefix_hash long, prefix array<long>"))


def _small(ids: DataFrame) -> DataFrame:
    """Checkpointed numbers, to be broadcast if they are few."""
    return F.broadcast(ids) if ids.count() <= BROADCAST_IDS else ids


def _sets(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """doc_id and shingles (sorted 64-bit values) of some documents."""

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array([s.tobytes() for _, s in shingle_sets(batch.column(1))], pa.binary())], ["doc_id", "shingles"])

    return staged(docs.select("doc_id", "text").join(_small(ids), "doc_id", "left_semi").mapInArrow(tidied(each), "doc_id long, shingles binary"))


def _enough(common: Column, n: Column, m: Column) -> Column:
    """Whether sets of n and m shingles with that many common ones in their prefixes can be similar.

    Up to the end of the prefix that ends first every common shingle is in both prefixes; after it come at most as many as that set has left.
    """
    left = lambda k: F.floor((4 * k + 4) / 5) - 1
    return 9 * (common + F.greatest(left(n), left(m))) >= 4 * (n + m)


def _verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        good = np.zeros(batch.num_rows, bool)
        for i, (x, y) in enumerate(zip(batch.column(2), batch.column(3), strict=True)):
            x, y = np.frombuffer(x.as_buffer(), _U), np.frombuffer(y.as_buffer(), _U)
            if len(x) > len(y):
                x, y = y, x
            at = np.searchsorted(y, x)
            at[at == len(y)] = 0
            both = int((y[at] == x).sum()) if len(y) else 0
            good[i] = both > 0 and 100 * both >= 80 * (len(x) + len(y) - both)
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], ["a", "b"]).filter(pa.array(good))


def _verified(docs: DataFrame, pairs: DataFrame) -> DataFrame:
    """The pairs (a, b) of documents that link. Pairs are checkpointed, so a document of very many pairs is split over tasks."""
    pairs = cut(pairs)
    sets = _sets(docs, cut(pairs.select(F.explode(F.array("a", "b")).alias("doc_id")).distinct()))
    left = pairs.join(sets.select(F.col("doc_id").alias("a"), F.col("shingles").alias("x")), "a")
    return cut(left.join(sets.select(F.col("doc_id").alias("b"), F.col("shingles").alias("y")), "b").select("a", "b", "x", "y").mapInArrow(tidied(_verify), "a long, b long"))


def _near_in_size(n: Column, m: Column) -> Column:
    return 5 * F.least(n, m) >= 4 * F.greatest(n, m)


def _pair(a: Column, b: Column) -> list[Column]:
    return [F.least(a, b).alias("a"), F.greatest(a, b).alias("b")]


class _Join:
    """Tables of one join, all of them staged or checkpointed."""

    def __init__(self, docs: DataFrame) -> None:
        self.docs = docs
        self.described = _described(docs)
        full = self.described.filter("n > 0 and doc_id is not null")
        known = F.when(F.col("doc_id").isNotNull(), F.struct("doc_id", "row"))
        classes = self.described.filter("n > 0").groupBy("f1", "f2").agg(F.min(known).alias("first"), F.count(F.lit(1)).alias("rows")).filter("first is not null")
        self.classes = cut(classes.select("f1", "f2", F.col("first.doc_id").alias("class"), F.col("first.row").alias("row"), "rows"))
        firsts = full.join(self.classes.select("row"), "row", "left_semi")
        groups = cut(firsts.groupBy("n", "prefix_hash").agg(F.min(F.struct("doc_id", "row")).alias("first"), F.count(F.lit(1)).alias("members")))
        group = groups.select("n", "prefix_hash", F.col("first.doc_id").alias("g"), "members")
        narrow = cut(firsts.select("n", "prefix_hash", F.col("doc_id").alias("doc")))
        self.members = cut(narrow.join(group.filter("members > 1"), ["n", "prefix_hash"]).select("doc", "g").distinct())
        heads = full.join(groups.select(F.col("first.row").alias("row")), "row", "left_semi").select(F.col("doc_id").alias("g"), "n", "prefix")
        self.prefixes = heads.select("g", "prefix")
        entries = heads.select("g", "n", F.posexplode("prefix").alias("pos", "token"))
        several = entries.groupBy("token").agg(F.count(F.lit(1)).alias("k")).filter("k > 1").select("token")
        with scratch() as keep:
            shared = staged(entries.join(several.hint("shuffle_hash"), "token", "left_semi"))
            self.entries = keep(self._with_alone(shared))

    def _with_alone(self, shared: DataFrame) -> DataFrame:
        # `alone`: prefix shingles that no other group has; the centre of a family of near copies has the fewest.
        counts = cut(shared.groupBy("g").agg(F.max("n").alias("m"), F.count(F.lit(1)).alias("k")).select("g", (F.col("m") - F.floor((4 * F.col("m") + 4) / 5) + 1 - F.col("k")).alias("alone")))
        return staged(shared.join(counts, "g"))

    def with_component(self, labels: DataFrame | None) -> tuple[DataFrame, DataFrame]:
        """entries with the least and greatest component (low, high) of the members of each group; members with their component."""
        if labels is None:
            return self.entries.withColumns({"low": F.col("g"), "high": F.col("g")}), self.members.withColumn("label", F.col("doc"))
        members = cut(self.members.join(labels.withColumnRenamed("v", "doc"), "doc", "left").withColumn("label", F.coalesce("label", "doc")))
        spans = members.groupBy("g").agg(F.min("label").alias("low"), F.max("label").alias("high"))
        groups = self.entries.select("g").distinct().join(labels.withColumnRenamed("v", "g"), "g", "left").join(spans, "g", "left")
        groups = cut(groups.select("g", F.coalesce("low", "label", "g").alias("low"), F.coalesce("high", "label", "g").alias("high")))
        entries = self.entries.join(groups, "g")
        open_tokens = entries.groupBy("token").agg(F.min("low").alias("l"), F.max("high").alias("h")).filter("l <> h").select("token")
        return staged(entries.join(cut(open_tokens), "token", "left_semi")), members

    def star_pairs(self, entries: DataFrame, members: DataFrame, salt: int) -> DataFrame:
        """Each group with some hubs of each of its shingles, each member with some of its group; pairs of different components only."""
        salts = range(salt * HUBS, salt * HUBS + HUBS)
        drawn = [F.min(F.struct((F.col("alone") if k % 2 == 0 else F.lit(0)).alias("central"), F.xxhash64("g", F.lit(k)).alias("draw"), F.col("g").alias("hub"), F.col("n").alias("hub_n"), F.col("low").alias("hub_low"), F.col("high").alias("hub_high"))) for k in salts]
        hubs = entries.groupBy("token").agg(F.array(*drawn).alias("m"))
        hubs = staged(hubs.select("token", F.explode(F.array_distinct(F.transform("m", lambda h: h.dropFields("central", "draw")))).alias("m")).select("token", "m.*"))
        met = entries.join(hubs, "token").filter((F.col("g") != F.col("hub")) & _near_in_size(F.col("n"), F.col("hub_n")) & ~((F.col("low") == F.col("high")) & (F.col("low") == F.col("hub_low")) & (F.col("hub_low") == F.col("hub_high"))))
        across = met.groupBy("g", "n", "hub", "hub_n").agg(F.count(F.lit(1)).alias("common")).filter(_enough(F.col("common"), F.col("n"), F.col("hub_n")))
        drawn = [F.min(F.struct(F.xxhash64("doc", F.lit(k)).alias("draw"), F.col("doc").alias("hub"), F.col("label").alias("hub_label"))) for k in salts]
        firsts = members.groupBy("g").agg(F.array(*drawn).alias("m"))
        firsts = cut(firsts.select("g", F.explode(F.array_distinct(F.transform("m", lambda h: h.dropFields("draw")))).alias("m")).select("g", "m.*"))
        inside = members.join(firsts, "g").filter((F.col("doc") != F.col("hub")) & (F.col("label") != F.col("hub_label")))
        return across.select(*_pair(F.col("g"), F.col("hub"))).union(inside.select(*_pair(F.col("doc"), F.col("hub")))).distinct()

    def all_pairs(self, entries: DataFrame, members: DataFrame) -> DataFrame:
        """All candidate pairs of documents in different components."""
        one = entries.select("token", F.col("g").alias("i"), F.col("n").alias("ni"), F.col("pos").alias("pi"), F.col("low").alias("li"), F.col("high").alias("hi"))
        two = entries.select("token", F.col("g").alias("p"), F.col("n").alias("np"), F.col("pos").alias("pp"), F.col("low").alias("lp"), F.col("high").alias("hp"))
        smaller = (F.col("ni") < F.col("np")) | ((F.col("ni") == F.col("np")) & (F.col("i") < F.col("p")))
        # At the first shingle that two prefixes share, what both sets have left bounds their overlap.
        ahead = 9 * F.least(F.col("ni") - F.col("pi"), F.col("np") - F.col("pp")) >= 4 * (F.col("ni") + F.col("np"))
        apart = ~((F.col("li") == F.col("hi")) & (F.col("lp") == F.col("hp")) & (F.col("li") == F.col("lp")))
        met = cut(one.join(two, "token").filter(smaller & (5 * F.col("ni") >= 4 * F.col("np")) & ahead & apart).select("i", "p", "ni", "np").distinct())
        firsts = self.prefixes.join(cut(met.select(F.explode(F.array("i", "p")).alias("g")).distinct()), "g", "left_semi")
        firsts = cut(firsts)
        both = met.join(firsts.select(F.col("g").alias("i"), F.col("prefix").alias("x")), "i").join(firsts.select(F.col("g").alias("p"), F.col("prefix").alias("y")), "p")
        groups = cut(both.filter(_enough(F.size(F.array_intersect("x", "y")), F.col("ni"), F.col("np"))).select("i", "p"))

        # A group of one member stands for itself.
        def expanded(pairs: DataFrame, group: str, doc: str, label: str) -> DataFrame:
            own = members.select(F.col("g").alias(group), F.col("doc").alias(doc), F.col("label").alias(label))
            return pairs.join(own, group, "left").withColumn(doc, F.coalesce(doc, group))

        across = expanded(expanded(groups, "i", "x", "lx"), "p", "y", "ly").filter((F.col("x") != F.col("y")) & (F.col("lx").isNull() | F.col("ly").isNull() | (F.col("lx") != F.col("ly"))))
        mixed = cut(members.groupBy("g").agg(F.min("label").alias("l"), F.max("label").alias("h")).filter("l <> h").select("g"))
        open_members = cut(members.join(mixed, "g", "left_semi"))
        one, two = open_members.select("g", F.col("doc").alias("x"), F.col("label").alias("lx")), open_members.select("g", F.col("doc").alias("y"), F.col("label").alias("ly"))
        inside = one.join(two, "g").filter("x < y and lx <> ly")
        return across.select(*_pair(F.col("x"), F.col("y"))).union(inside.select(*_pair(F.col("x"), F.col("y")))).distinct()

    def labels(self, rounds: int = ROUNDS) -> DataFrame:
        """(v, label) of the linked classes: rounds of hubs, then all open pairs."""
        labels = None
        for number in range(rounds + 1):
            with scratch():
                entries, members = self.with_component(labels)
                found = _verified(self.docs, self.star_pairs(entries, members, number) if number < rounds else self.all_pairs(entries, members))
            links = found if labels is None else found.union(labels.select(F.col("v").alias("a"), F.col("label").alias("b")))
            labels = components(links)
        return labels


def linked(docs: DataFrame, rounds: int = ROUNDS) -> DataFrame:
    """One row per document: doc_id, n_shingles, component_id, the least doc_id that links lead to."""
    with scratch():
        join = _Join(docs)
        labels = join.labels(rounds)
        known = join.classes.join(labels.withColumnRenamed("v", "class"), "class", "left").select("f1", "f2", "rows", "class", F.coalesce("label", "class").alias("component"))
        # A class of one document that links with nothing needs no row: its document is its component. The others go to all parts of their documents.
        told = cut(known.filter("rows > 1 or component <> class").select("f1", "f2", "component")).withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(_PARTS - 1))))
        rows = cut(join.described.select("doc_id", "n", F.when(F.col("n") > 0, F.col("f1")).otherwise(F.col("row")).alias("f1"), "f2", F.pmod(F.col("row"), F.lit(_PARTS)).cast("int").alias("part")))
    # Rows of one doc_id with different sets are one vertex: the class stands for its least doc_id, which may be another's.
    return rows.join(told, ["f1", "f2", "part"], "left").select("doc_id", F.col("n").cast("long").alias("n_shingles"), F.when(F.col("n") == 0, F.col("doc_id")).otherwise(F.coalesce("component", "doc_id")).alias("component_id"))


def one_of_each(docs: DataFrame, rounds: int = ROUNDS) -> DataFrame:
    """One row of each component, that of its least doc_id, with all columns; of rows of one doc_id the one with the least text.

    Rows without a word link with nothing and rows without doc_id have no number to be chosen by: both are kept. Texts are only shuffled where the numbers
    to drop are too many to broadcast, and for rows of repeated numbers.
    """
    rows = cut(linked(docs, rounds).filter("n_shingles > 0 and doc_id is not null"))
    dropped = _small(cut(rows.filter("component_id <> doc_id").select("doc_id").distinct()))
    repeated = _small(cut(rows.groupBy("doc_id").count().filter("count > 1").select("doc_id")))
    chosen = F.col("doc_id").isNotNull() & F.coalesce(F.col("text").rlike(WORD), F.lit(False))
    kept = docs.filter(chosen).join(dropped, "doc_id", "left_anti").select(*docs.columns)
    order = W.partitionBy("doc_id").orderBy("text")
    first = kept.join(repeated, "doc_id", "left_semi").withColumn("_nth", F.row_number().over(order)).filter("_nth = 1")
    return kept.join(repeated, "doc_id", "left_anti").select(*docs.columns).union(first.select(*docs.columns)).union(docs.filter(~chosen).select(*docs.columns))
