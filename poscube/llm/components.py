"""Connected components of a graph of links, by label propagation with pointer jumping; nothing is gathered on the driver.

Defined cases: links of a vertex to itself and repeated links count for nothing; links with a null end are dropped; without links there are no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut

#: Parts into which the vertices of one label are dealt while they follow it.
SALTS = 32
#: A vertex is a hub if it has more links than this, and more than one in MOST_HUBS of all links: there are 2 * MOST_HUBS hubs at most, so that they can be broadcast.
HUB_LINKS, MOST_HUBS = 32, 50_000


def components(links: DataFrame) -> DataFrame:
    """(v, label) of every vertex of links (a, b): label is the least vertex of its component.

    Each round takes the least label among neighbours and then the label's own label, so labels travel twice as far each time.
    The labels of hubs are broadcast to their links, so that these never meet in one task. Only vertices that are
    labels are jumped to; they are few, and go to all SALTS parts of the vertices that bear them, so that no component meets in one task either.
    """
    edges = links.filter("a <> b").select(F.explode(F.array(F.struct(F.col("a").alias("v"), F.col("b").alias("w")), F.struct(F.col("b").alias("v"), F.col("a").alias("w")))).alias("e")).select("e.*").distinct()
    edges = cut(edges)
    degrees = edges.groupBy("w").agg(F.count(F.lit(1)).alias("links"))
    hubs = F.broadcast(cut(degrees.filter(F.col("links") > max(HUB_LINKS, edges.count() // MOST_HUBS)).select("w")))
    plain, starred = edges.join(hubs, "w", "left_anti"), edges.join(hubs, "w", "left_semi")
    labels = cut(edges.groupBy("v").agg(F.least(F.col("v"), F.min("w")).alias("label")))
    while True:
        there = labels.select(F.col("v").alias("w"), "label")
        of_hubs = F.broadcast(cut(there.join(hubs, "w", "left_semi")))
        near = plain.join(there, "w").select("v", "label").union(starred.join(of_hubs, "w").select("v", "label")).groupBy("v").agg(F.min("label").alias("near"))
        salt = F.pmod(F.xxhash64("v"), F.lit(SALTS)).cast("int").alias("salt")
        moved = cut(labels.join(near, "v").select("v", F.least("label", "near").alias("label"), F.col("label").alias("old"), salt))
        heads = moved.select(F.col("label").alias("v")).distinct()
        jump = cut(moved.join(heads, "v", "left_semi").select(F.col("v").alias("label"), F.col("label").alias("further")))
        salted = jump.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        # A merge join even if one side is small: a broadcast of the vertices would leave each label's in the task of its one row.
        after = cut(moved.join(salted.hint("merge"), ["label", "salt"]).select("v", F.col("further").alias("label"), "old"))
        labels = after.select("v", "label")
        if after.filter("label <> old").isEmpty():
            return labels
