"""Mixing sources to target weights by Pfair scheduling (operator 2; DataFrame functions only).

Documents of a source form blocks of ``block`` documents. In a period of L slots a source with c blocks gets, for its block j, the release time
floor(j*L/c) and the deadline ceil((j+1)*L/c); each slot goes to the released block with the earliest deadline. Ties: source name, but sources of one
block per period come last, the largest first. For one resource this is a feasible schedule, and at every slot each source's share deviates from its
weight by less than one block.

Weights are rounded to whole blocks per period, q of them per source. The schedule is a sequence of periods: period m holds
min(q, N - m*q) blocks of a source of N blocks, so a source that runs out leaves the rest to the others in their own proportions, and nothing
is dropped or repeated. Periods between two such events are alike, so only one period per event is scheduled, and every document finds its
slot by arithmetic: no step is sequential in the number of documents.

Any number of sources: those of q > 1 have a weight of at least 1.5/period, so there are fewer than ``period`` of them, and only their blocks are
scheduled one by one (SQL ``aggregate``, one row per event). The one block of all other sources may lie anywhere in its period and has the last
deadline: the source of rank r takes the r-th slot that is left over, by arithmetic. The number of events is at most two per source of q > 1 and one
per distinct size of the others (at most the square root of twice their blocks).

Ranks within a source come from hash buckets (``salts``): counts per (source, bucket) are summed up, and the row number is taken
inside a bucket only; a source with a third of all rows is spread over all tasks. Tables that are broadcast: one row each of totals and of the scheduled
sources; the starts of the scheduled periods, in at most ``LOOKUP`` rows; the slots of the scheduled periods, if counted to be at most ``BROADCAST_SLOTS``.

Cases: null source counts as the empty name; rows of null doc_id are spread and ordered by a hash of all their columns, which also decides the order
of rows that repeat a doc_id; an empty table gives an empty result; all other columns are carried, whatever their names; sources without a weight get
the smallest one.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import packed, quoted, row_hash, unpacked, written

BLOCK = 8
PERIOD = 1000
#: Target weights by default: the number of documents to this power (below 1: small sources are favoured).
POWER = 0.5
ROWS_PER_BUCKET = 20_000
#: Rows of the schedule (about 100 bytes each) that are broadcast; a longer one is joined by shuffle.
BROADCAST_SLOTS = 200_000
#: Rows of the table by which a block finds the start of its scheduled period.
LOOKUP = 1 << 16
#: Buckets by which sources of equal size are ranked.
RANK_BUCKETS = 256


def _beside(df: DataFrame, one: DataFrame) -> DataFrame:
    """``df`` with the columns of a table of one row."""
    return df.join(F.broadcast(one.withColumn("one", F.lit(1))), F.lit(1) == F.col("one")).drop("one")


def source_table(docs: DataFrame, weights: dict[str, float] | None, block: int, period: int, power: float) -> DataFrame:
    """name, n (documents), blocks, weight (sums to 1), quota (blocks per period); one row per source."""
    n = docs.groupBy(F.coalesce(F.col("source").cast("string"), F.lit("")).alias("name")).agg(F.count(F.lit(1)).alias("n"))
    if weights is None:
        raw = F.pow(F.col("n").cast("double"), F.lit(float(power)))
    elif weights:
        raw = F.coalesce(F.element_at(F.create_map(*[F.lit(x) for kv in sorted(weights.items()) for x in (kv[0], float(kv[1]))]), F.col("name")), F.lit(0.0))
    else:
        raw = F.lit(1.0)
    n = n.withColumn("raw", raw)
    share = F.coalesce(F.try_divide(F.col("raw"), F.col("total")), F.lit(0.0))
    rows = _beside(n, n.agg(F.sum("raw").alias("total")))
    return rows.select("name", "n", F.ceil(F.col("n") / block).alias("blocks"), share.alias("weight"), F.greatest(F.lit(1), F.round(share * period).cast("long")).alias("quota"))


def ranks(sources: DataFrame) -> DataFrame:
    """name, rank (0, 1, ... by falling size) of the sources of one block per period; equal sizes are ranked within hash buckets."""
    few = sources.where("quota = 1").select("name", "blocks", F.pmod(F.xxhash64("name"), F.lit(RANK_BUCKETS)).cast("int").alias("h"))
    per = few.groupBy("blocks", "h").agg(F.count(F.lit(1)).alias("c"))
    size = per.groupBy("blocks").agg(F.sum("c").alias("c"))
    larger = size.select("blocks", F.coalesce(F.sum("c").over(Window.orderBy(F.desc("blocks")).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("larger"))
    alike = per.select("blocks", "h", F.coalesce(F.sum("c").over(Window.partitionBy("blocks").orderBy("h").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("alike"))
    nth = few.withColumn("nth", F.row_number().over(Window.partitionBy("blocks", "h").orderBy("name")))
    return nth.join(alike, ["blocks", "h"]).join(larger, "blocks").select("name", (F.col("larger") + F.col("alike") + F.col("nth") - 1).alias("rank"))


def periods(sources: DataFrame) -> DataFrame:
    """m0, s (sources of q > 1), c (their blocks), len, base: every first period after an event, with its length and the slots before it."""
    many, few = sources.where("quota > 1"), sources.where("quota = 1")
    zero = F.lit(0).cast("long")
    events = many.select(F.explode(F.expr("array(0L, blocks div quota, (blocks + quota - 1) div quota)")).alias("m0"), zero.alias("ends"))
    events = events.unionByName(few.select(F.explode(F.expr("array(struct(0L AS m0, 0L AS ends), struct(cast(blocks AS bigint) AS m0, 1L AS ends))")).alias("e")).select("e.*"))
    events = events.groupBy("m0").agg(F.sum("ends").alias("ends"))
    later = Window.orderBy(F.desc("m0")).rowsBetween(Window.unboundedPreceding, -1)
    events = events.select("m0", F.coalesce(F.sum("ends").over(later), zero).alias("alone"), F.lag("m0").over(Window.orderBy(F.desc("m0"))).alias("next"))
    one = many.agg(F.sort_array(F.collect_list(F.struct("name", F.col("blocks").cast("long").alias("blocks"), "quota"))).alias("s"))
    count = "transform(s, x -> least(x.quota, greatest(0L, x.blocks - m0 * x.quota)))"
    length = _beside(events, one).select("m0", "next", (F.expr(f"aggregate({count}, 0L, (a, x) -> a + x)") + F.col("alone")).alias("len")).where("len > 0")
    before = Window.orderBy("m0").rowsBetween(Window.unboundedPreceding, -1)
    length = length.select("m0", "len", F.coalesce(F.sum(F.expr("len * (next - m0)")).over(before), zero).alias("base"))
    return _beside(length.repartition("m0"), one).withColumn("c", F.expr(count))


def schedule(sources: DataFrame) -> DataFrame:
    """m0, len, base and ``done`` of every scheduled period: source, k, slot, release and deadline of its blocks of sources of q > 1, in slot order."""
    pick = """
        array_min(filter(transform(c, (x, i) -> struct(CASE WHEN acc.next[i] < x AND acc.next[i] * len div x <= t THEN ((acc.next[i] + 1) * len + x - 1) div x END AS deadline, i AS i, acc.next[i] AS k)), y -> y.deadline IS NOT NULL))"""
    # the next slot at which a block is released; the slots between are left over
    now = "greatest(acc.t, array_min(transform(c, (x, i) -> CASE WHEN acc.next[i] < x THEN acc.next[i] * len div x END)))"
    took = f"""
        transform(array({now}), t -> transform(array({pick}), p -> struct(transform(acc.next, (v, i) -> CASE WHEN i = p.i THEN v + 1 ELSE v END) AS next, t + 1 AS t,
          concat(acc.done, array(struct(p.i AS i, p.k AS k, t AS slot, p.deadline AS deadline))) AS done))[0])[0]"""
    fold = f"""
        aggregate(array_repeat(0, cast(aggregate(c, 0L, (a, x) -> a + x) AS int)),
          struct(transform(c, x -> 0L) AS next, 0L AS t, cast(array() AS array<struct<i: int, k: bigint, slot: bigint, deadline: bigint>>) AS done),
          (acc, n) -> {took}).done"""
    done = "transform(d, p -> struct(s[p.i].name AS name, p.k AS k, p.slot AS slot, p.k * len div c[p.i] AS release, p.deadline AS deadline))"
    return periods(sources).withColumn("d", F.expr(fold)).select("m0", "len", "base", F.expr(done).alias("done"))


def _starts(plan: DataFrame) -> tuple[DataFrame, int, int]:
    """(bucket, starts), width, last bucket: the scheduled periods that periods bucket * width, ... of a bucket may belong to; at most ``LOOKUP`` rows."""
    end = plan.agg(F.max("m0")).first()[0] or 0
    width = end // LOOKUP + 1
    inside = plan.groupBy(F.expr(f"m0 div {width}").alias("bucket")).agg(F.sort_array(F.collect_list("m0")).alias("inside"), F.max("m0").alias("top"))
    rows = plan.sparkSession.range(end // width + 1).select(F.col("id").alias("bucket")).join(inside, "bucket", "left")
    carried = F.last("top", ignorenulls=True).over(Window.orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1))
    return rows.select("bucket", F.array_compact(F.concat(F.array(carried), F.coalesce("inside", F.array().cast("array<bigint>")))).alias("starts")), width, end // width


def mix(docs: DataFrame, weights: dict[str, float] | None = None, block: int = BLOCK, period: int = PERIOD, power: float = POWER, into: str = "__mix") -> DataFrame:
    """``docs`` with a struct ``into``: source, block (of the source), slot (of the mixture), release, deadline, position, target weight.

    A column of ``docs`` that already has the name ``into`` is kept; the struct's name then gets underscores until it is new.
    """
    if block < 1 or period < 1:
        raise ValueError("block and period must be positive")
    while into.lower() in (c.lower() for c in docs.columns):
        into += "_"
    salts = min(65_536, max(64, docs.count() // ROWS_PER_BUCKET))
    src = written(source_table(docs, weights, block, period, power), "sources")
    plan = written(schedule(src), "schedule")
    starts, width, last = _starts(plan)
    tie = row_hash(docs)
    salt = F.pmod(F.xxhash64("doc_id", F.when(F.col("doc_id").isNull(), tie), F.lit(7)), F.lit(salts)).cast("int")
    rows = packed(docs, name=F.coalesce(F.col("source").cast("string"), F.lit("")), salt=salt, doc=F.col("doc_id"), tie=tie)
    per = rows.groupBy("name", "salt").agg(F.count(F.lit(1)).alias("c"))
    before = Window.partitionBy("name").orderBy("salt").rowsBetween(Window.unboundedPreceding, -1)
    per = per.select("name", "salt", F.coalesce(F.sum("c").over(before), F.lit(0)).alias("off"))
    per = per.join(src.select("name", "quota", "weight"), "name").join(ranks(src), "name", "left")
    inside = Window.partitionBy("name", "salt").orderBy(F.xxhash64("doc"), "doc", "tie")
    # dealt by (name, salt) for the window already: this join moves the small side only
    rows = rows.withColumn("rn", F.row_number().over(inside)).join(per, ["name", "salt"])
    rows = rows.withColumn("r", F.col("off") + F.col("rn") - 1).withColumn("b", F.expr(f"r div {block}"))
    rows = rows.withColumn("m", F.expr("b div quota")).withColumn("k", F.expr("b % quota")).withColumn("bucket", F.expr(f"least(m div {width}, {last}L)"))
    rows = rows.join(F.broadcast(starts), "bucket").withColumn("m0", F.expr("array_max(filter(starts, x -> x <= m))")).drop("bucket", "starts")
    # sources of q > 1 have their slots by name; the others take those left over, before which lie as many taken ones as have at most ``rank`` free ones before them
    slots = plan.select("m0", "len", "base", F.explode("done").alias("d")).select("m0", "d.name", "d.k", F.struct("len", "base", "d.slot", "d.release", "d.deadline").alias("p"))
    left = plan.select("m0", F.struct("len", "base", F.expr("transform(done, (d, j) -> d.slot - j)").alias("free")).alias("l"))
    brief = plan.agg(F.sum(F.size("done") + 1)).first()[0] or 0
    if brief <= BROADCAST_SLOTS:
        slots, left = F.broadcast(slots), F.broadcast(left)
    rows = rows.join(slots, ["name", "m0", "k"], "left").join(left, "m0")
    own = F.expr("coalesce(p, struct(l.len, l.base, rank + size(filter(l.free, x -> x <= rank)) AS slot, 0L AS release, l.len AS deadline))")
    rows = rows.withColumn("p", own).drop("l")
    start = F.expr("p.base + (m - m0) * p.len")
    slot = start + F.col("p.slot")
    mixed = F.struct(
        F.col("name").alias("source"), F.col("b").alias("block"), slot.alias("slot"), (start + F.col("p.release")).alias("release"), (start + F.col("p.deadline")).alias("deadline"),
        (slot * block + F.expr(f"r % {block}")).alias("position"), F.col("weight").alias("weight"),
    )
    return unpacked(rows, docs, mixed.alias(into))


def mixed_order(docs: DataFrame, **options) -> DataFrame:
    """All rows of ``docs``, range-partitioned and sorted in the order of the mixture."""
    rows = mix(docs, **options)
    place = quoted(rows.columns[-1]).getField("position")
    return rows.repartitionByRange(place).sortWithinPartitions(place).select(*[quoted(c) for c in docs.columns])


def placed(docs: DataFrame) -> DataFrame:
    """``docs`` read from files that ``mixed_order`` wrote, with the position (0, 1, ...) of each row in the mixture as last column ``__position``.

    A row's place is its file's place by name and its own place in the file; only one count per file is gathered.
    """
    rows = packed(docs, file=F.col("_metadata.file_name"), at=F.col("_metadata.row_index"))
    size = rows.groupBy("file").agg(F.count(F.lit(1)).alias("n"))
    base = written(size.select("file", F.coalesce(F.sum("n").over(Window.orderBy("file").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("base")), "files")
    return unpacked(rows.join(F.broadcast(base) if base.count() <= BROADCAST_SLOTS else base, "file"), docs, (F.col("base") + F.col("at")).alias("__position"))
