"""Dealing the members of large groups to tasks of bounded size, without all pairs of blocks.

A group is the rows of one ``hub``; ``bytes`` is the size of a member and ``unit`` that of a block. First every block meets the hub. Links found
that way tie most of a group of alike members into one component; only members that they leave apart must meet the rest.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def blocks(size: Column, unit: int) -> Column:
    return F.ceil(size / unit).cast("int")


def sized(members: DataFrame, unit: int) -> DataFrame:
    """``members`` (hub, rep, bytes, ...) with ``blocks``, the number of blocks of their group."""
    return members.join(members.groupBy("hub").agg(blocks(F.sum("bytes"), unit).alias("blocks")), "hub")


def hub_first(members: DataFrame) -> DataFrame:
    """Every block of ``sized`` members together with the hub: about a row per member."""
    own = F.when(F.col("rep") == F.col("hub"), F.sequence(F.lit(0), F.col("blocks") - 1)).otherwise(F.array(F.pmod(F.xxhash64("rep"), "blocks").cast("int")))
    return members.withColumn("own", F.explode(own)).withColumn("i", F.col("own")).withColumn("j", F.col("own"))


def apart(members: DataFrame, unit: int) -> DataFrame:
    """hub, main (the root most of its bytes have), apart, tied (blocks outside and inside it) of groups (hub, root, bytes) with several roots."""
    by_root = members.groupBy("hub", "root").agg(F.sum("bytes").alias("s"))
    by_hub = by_root.groupBy("hub").agg(F.max_by("root", F.struct("s", "root")).alias("main"), F.max("s").alias("s"), F.sum("s").alias("all")).where("s < all")
    return by_hub.select("hub", "main", blocks(F.col("all") - F.col("s"), unit).alias("apart"), blocks(F.col("s"), unit).alias("tied"))


def across(members: DataFrame, part: DataFrame) -> DataFrame:
    """Members outside the main component of their group meet each other and all the rest, in pairs of blocks."""
    loose, spread = F.col("root") != F.col("main"), F.xxhash64("rep")
    own = F.when(loose, F.pmod(spread, "apart")).otherwise(F.col("apart") + F.pmod(spread, "tied")).cast("int")
    other = F.sequence(F.lit(0), F.col("apart") - 1 + F.when(loose, F.col("tied")).otherwise(F.lit(0)))
    dealt = members.join(part, "hub").withColumn("own", own).withColumn("other", F.explode(other))
    return dealt.withColumn("i", F.least("own", "other")).withColumn("j", F.greatest("own", "other")).drop("main", "apart", "tied", "other")
