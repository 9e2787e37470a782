"""Connected components of a link table, by alternating stars.

Each round every node links its larger neighbours to the least node it knows, then its smaller ones to
their least; the links stay at most as many as they were, a node with very many neighbours is only ever
aggregated (map-side) and joined (AQE splits it), and each round is written to the shared folder.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treegrow.llm.common import cut


def _star(links: DataFrame, large: bool) -> DataFrame:
    """links: (hi, lo) with hi > lo.  Large: hang larger neighbours on the least; small: the smaller ones and the node."""
    if large:
        both = links.select(F.col("hi").alias("u"), F.col("lo").alias("v")).unionAll(links.select(F.col("lo").alias("u"), F.col("hi").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        out = both.join(least, "u").where("v > u")
    else:
        both = links.select(F.col("hi").alias("u"), F.col("lo").alias("v"))
        least = both.groupBy("u").agg(F.min("v").alias("m"))
        out = both.join(least, "u").unionByName(least.select("u", F.col("u").alias("v"), "m"))
    hung = out.where("v <> m").select(F.greatest("v", "m").alias("hi"), F.least("v", "m").alias("lo"))
    return hung if large else hung.distinct()  # rows that repeat change no minimum, and the small star follows


def components(links: DataFrame) -> DataFrame:
    """node, component (its least node) for every node of ``links`` (a, b); an empty table gives no rows.

    The links of the last round are stars: each node hangs on the least of its component.
    """
    now = cut(links.where("a <> b").select(F.greatest("a", "b").alias("hi"), F.least("a", "b").alias("lo")).distinct())
    before = None
    while True:
        now = cut(_star(_star(now, True), False))
        sums = now.agg(F.count("*"), F.sum(F.xxhash64("hi", "lo").cast("decimal(38,0)"))).first()
        if sums == before:
            break
        before = sums
    return now.select(F.col("hi").alias("node"), F.col("lo").alias("component")).unionAll(now.select(F.col("lo").alias("node"), F.col("lo").alias("component")).distinct())
