"""Record-to-child probes for the vertical layout; every variant must give the same (tid, side)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

SMALL_ROWS = 1_000_000  # probes up to this many rows are broadcast, larger ones are joined


def winner_sides(frame: DataFrame, test: Column) -> DataFrame:
    """node_id, tid, side of the winning list: a scan with the test applied."""
    return frame.select("node_id", "tid", F.when(F.coalesce(test, F.lit(False)), "L").otherwise("R").alias("side"))


def _sized(probe: DataFrame) -> DataFrame:
    few = probe.limit(SMALL_ROWS + 1).count() <= SMALL_ROWS
    return F.broadcast(probe) if few else probe


def by_hash(sides: DataFrame, others: DataFrame) -> DataFrame:
    """All ids of the node in a hash table."""
    return others.join(_sized(sides), ["node_id", "tid"]).select("tid", "side")


def by_smaller_child(sides: DataFrame, others: DataFrame) -> DataFrame:
    """Only the ids of each node's smaller child; the rest belong to its sibling."""
    n = sides.groupBy("node_id").agg(F.count_if(F.col("side") == "L").alias("l"), F.count_if(F.col("side") == "R").alias("r"))
    small = n.select("node_id", F.when(F.col("l") <= F.col("r"), "L").otherwise("R").alias("small"))
    kept = sides.join(F.broadcast(small), "node_id").where("side = small").select("node_id", "tid", F.lit(True).alias("hit"))
    joined = others.join(F.broadcast(small), "node_id").join(_sized(kept), ["node_id", "tid"], "left")
    return joined.select("tid", F.when(F.col("hit"), F.col("small")).otherwise(F.when(F.col("small") == "L", "R").otherwise("L")).alias("side"))


def bitmap(sides: DataFrame, key: str = "tid", keys: tuple[str, ...] = ()) -> DataFrame:
    """bucket, bits: one bit for each id that goes left, 32768 ids to a row."""
    own = sides.where("side = 'L'")
    return own.groupBy(*keys, F.expr(f"bitmap_bucket_number({key})").alias("bucket")).agg(F.expr(f"bitmap_construct_agg(bitmap_bit_position({key}))").alias("bits"))


def _bit(key: str) -> Column:
    pos = F.expr(f"bitmap_bit_position({key})")
    byte = F.conv(F.hex(F.expr(f"substr(bits, cast(bitmap_bit_position({key}) div 8 as int) + 1, 1)")), 16, 10).cast("int")
    return F.when(F.col("bits").isNotNull() & (F.shiftright(byte, 0).bitwiseAND(F.expr(f"shiftleft(1, cast(bitmap_bit_position({key}) % 8 as int))")) > 0), "L").otherwise("R") if pos is not None else None


def by_global_bitmap(sides: DataFrame, others: DataFrame) -> DataFrame:
    """One bitmap over all ids of the training set, shared by the leaves of a level, joined by bucket."""
    keyed = others.withColumn("bucket", F.expr("bitmap_bucket_number(tid)"))
    return keyed.join(bitmap(sides), "bucket", "left").select("tid", _bit("tid").alias("side"))


def by_local_bitmap(sides: DataFrame, others: DataFrame) -> DataFrame:
    """Ids renumbered from zero in each leaf, and a bitmap for each leaf."""
    over = Window.partitionBy("node_id").orderBy("tid")
    index = sides.select("node_id", "tid", "side", (F.row_number().over(over) - 1).cast("long").alias("pos"))
    bits = bitmap(index, "pos", ("node_id",))
    keyed = others.join(index.select("node_id", "tid", "pos"), ["node_id", "tid"]).withColumn("bucket", F.expr("bitmap_bucket_number(pos)"))
    return keyed.join(bits, ["node_id", "bucket"], "left").select("tid", _bit("pos").alias("side"))


def by_steps(sides: DataFrame, others: DataFrame, steps: int = 4) -> DataFrame:
    """A probe larger than memory: a part of the ids at a time."""
    out = None
    for k in range(steps):
        part = by_hash(sides.where(F.pmod("tid", F.lit(steps)) == k), others.where(F.pmod("tid", F.lit(steps)) == k))
        out = part if out is None else out.unionAll(part)
    return out


def by_expression(frame: DataFrame, test: Column) -> DataFrame:
    """No probe: the wide row answers the test itself."""
    return frame.select("tid", F.when(F.coalesce(test, F.lit(False)), "L").otherwise("R").alias("side"))


def by_allgather(sides: DataFrame, others: DataFrame, workers: int) -> tuple[DataFrame, int]:
    """Every worker gets all ids of the winning list; also the number of ids sent."""
    return others.join(_sized(sides), ["node_id", "tid"]).select("tid", "side"), sides.count() * workers


def probe_size(n: int, left: int, leaves: int = 1) -> dict[str, int]:
    """Entries or bits held by each variant for n records of which ``left`` go left."""
    return {"hash_entries": n, "smaller_child_entries": min(left, n - left), "global_bits": n, "local_bits": n, "local_index_entries": n, "expression": 0, "per_group_bits": n * leaves}
