"""Mixing sources to target weights by weighted fair queueing, in DataFrame functions only.

Each source lines its shuffled documents up, twice over (a document is taken at most twice). The
virtual finish time of a copy is the number of its source's words up to its end, divided by the
source's target. All copies are range-sorted by that time and the mix takes them until the total
budget is spent, so at any point of the queue every source is served in proportion to its target.

No window spans a whole source: running sums are taken inside slices of the shuffle order and then
shifted by the totals of the slices before. Rows that share one key, or have none, lie at one place of
that order; where they are many, the place is cut into slices of its own by size. The global order needs
no sort of all copies either: word totals of narrow ranges of finish time tell in which one the budget
ends, and only the copies of that range are put in order one by one.

Edge cases: rows with a null order key queue by size after the others of their source in each round, rows
with one key by size; null texts have size 0; a null source is a source of its own, the last one; documents
of size 0 take 0 words; very long texts count in full, and a document that the rest of the budget cannot
hold is not taken; ties of finish time fall by source, key and round; repeated rows are items of their own
here, and in :func:`mixed_documents` rows that are equal in all columns are one item, taken together; an
empty table gives no rows; other columns pass through, except that one with the name of an added column is
replaced.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import free_name, keep, read, whole_text
from .quality_rules import word_count

PRIME = 2147483647
ROUNDS = ((48271, 0), (69621, 7919))
WEIGHTS = (3, 1, 2)
EPOCHS = 2


def shuffle_key(key: Column, epoch: Column) -> Column:
    """Two multiplicative rounds modulo a prime: a fixed shuffle that any engine can repeat."""
    x = F.pmod(key, F.lit(PRIME))
    for factor, per_epoch in ROUNDS:
        x = F.pmod(x * F.lit(factor).cast("long") + epoch * F.lit(per_epoch).cast("long"), F.lit(PRIME))
    return x


def source_targets(sizes: DataFrame, weights: Sequence[float] = WEIGHTS, share: float = 1.5, most: float = 2.0) -> DataFrame:
    """(source, source_size, n_items) -> the same with ``sid``, ``weight`` and ``target``.

    Targets are proportional to the weights, dealt by source name in turn, and stop at ``most`` times the
    source; what is above goes to the others by weight. Sources in order of the level at which they are full
    give that fixed point at once: the level is the rest of the budget over the rest of the weights. One row
    per source goes through this step.
    """
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    deal = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.pmod(F.col("sid") - 1, F.lit(len(weights))) + 1).cast("int"))
    rows = sizes.withColumn("sid", F.row_number().over(by_name)).withColumn("weight", deal)
    rows = rows.withColumn("most", F.lit(float(most)) * F.col("source_size")).withColumn("full_at", F.col("most") / F.col("weight"))
    filled = Window.orderBy("full_at", "sid")
    everything = Window.partitionBy()
    before = F.coalesce(F.sum("most").over(filled.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0))
    rest = F.sum("weight").over(filled.rowsBetween(0, Window.unboundedFollowing))
    rows = rows.withColumn("level", (F.lit(float(share)) * F.sum("source_size").over(everything) - before) / rest)
    final = F.min(F.when(F.col("full_at") > F.col("level"), F.col("level"))).over(everything)
    rows = rows.withColumn("final", final)
    return rows.select(
        "sid", "source", "source_size", "n_items", "weight", F.when(F.col("full_at") > F.col("level"), F.col("weight") * F.col("final")).otherwise(F.col("most")).alias("target")
    )


def fair_queue(items: DataFrame, order_key: str, weights: Sequence[float] = WEIGHTS, share: float = 1.5, slice_rows: int = 1_000_000) -> DataFrame:
    """Items (``order_key`` integral, source, size, others) -> the same with source_size, target and ``copies`` taken.

    ``slice_rows`` bounds the rows of one running sum; the number of slices follows the number of items.
    """
    items = items.drop("source_size", "target", "sid", "most", "full_at", "level", "final", "copies", "_rid")
    items = keep(items.withColumn("_rid", F.monotonically_increasing_id()), "mix-items")
    per_source = items.groupBy("source").agg(F.sum("size").alias("source_size"), F.count("*").alias("n_items"))
    targets = keep(source_targets(per_source, weights, share), "mix-targets")
    total, n_items = targets.agg(F.sum("source_size"), F.sum("n_items")).first()
    budget = share * (total or 0)
    slices = 256
    while slices * slice_rows < EPOCHS * (n_items or 0):
        slices *= 2

    served = items.join(targets.drop("n_items", "weight"), items["source"].eqNullSafe(targets["source"])).drop(targets["source"])
    line = served.select("_rid", "sid", "size", "target", F.col(order_key).cast("long").alias("_key"), F.explode(F.sequence(F.lit(1), F.lit(EPOCHS))).alias("epoch"))
    line = line.withColumn("_place", shuffle_key(F.col("_key"), F.col("epoch")))
    # rows at one place of the order - a key with many rows, or null keys, which come last - are cut by key and size;
    # among rows of equal key and size the order is free, so they are dealt out
    line = line.withColumn("_bucket", F.coalesce(F.floor(F.col("_place") * F.lit(slices) / F.lit(PRIME)), F.lit(slices)))
    crowds = items.groupBy(F.col(order_key).cast("long").alias("_key")).agg(F.count("*").alias("n")).filter((F.col("n") > slice_rows // 4) & F.col("_key").isNotNull())
    crowds = crowds.select("_key", F.explode(F.sequence(F.lit(1), F.lit(EPOCHS))).alias("epoch")).withColumn("_place", shuffle_key(F.col("_key"), F.col("epoch")))
    crowds = crowds.groupBy("epoch", F.floor(F.col("_place") * F.lit(slices) / F.lit(PRIME)).alias("_bucket")).agg(F.collect_set("_place").alias("_crowds"))
    line = line.join(F.broadcast(keep(crowds, "mix-crowds")), ["epoch", "_bucket"], "left")  # at most eight places per slice_rows items
    crowded = F.col("_place").isNull() | F.coalesce(F.array_contains("_crowds", F.col("_place")), F.lit(False))
    own = {"_key": F.coalesce("_key", F.lit(0)), "size": F.col("size"), "_rid": F.pmod(F.xxhash64("_rid"), F.lit(slices))}
    cut = {f"_cut{c}": F.when(crowded, x).otherwise(F.lit(0)).cast("long") for c, x in own.items()}
    after = F.coalesce(F.size(F.filter("_crowds", lambda p: p < F.col("_place"))), F.lit(0))
    line = line.withColumns({"_after": F.greatest(after, F.lit(0)), "_crowded": crowded.cast("int"), **cut}).drop("_crowds")
    order = ["epoch", "_bucket", "_after", "_crowded", *cut]
    cell = ["sid", *order]
    sums = line.groupBy(*cell).agg(F.sum("size").alias("_words"))
    ahead = Window.partitionBy("sid").orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    offsets = sums.select(*cell, F.coalesce(F.sum("_words").over(ahead), F.lit(0)).alias("_ahead"))
    inside = Window.partitionBy(*cell).orderBy("_place", "_key", "size", "_rid").rowsBetween(Window.unboundedPreceding, 0)
    line = line.withColumn("_upto", F.sum("size").over(inside)).join(offsets, cell)
    finish = F.when(F.col("target") > 0, (F.col("_ahead") + F.col("_upto")).cast("double") / F.col("target")).otherwise(F.lit(0.0))
    line = line.select("_rid", "sid", "size", "_key", "epoch", finish.alias("finish"))
    line = keep(line.withColumn("_range", F.floor(F.least("finish", F.lit(1000.0)) * 4 * slices)), "mix-queue")

    # the range of finish times in which the budget ends, and what is spent before it
    ranges = line.groupBy("_range").agg(F.sum("size").alias("_words"))
    spent = F.sum("_words").over(Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, 0))
    cut = ranges.withColumn("_spent", spent).filter(F.col("_spent") > budget).orderBy("_range").select("_range", F.col("_spent") - F.col("_words")).first()
    if cut is None:
        taken = line
    else:
        queue = Window.orderBy("finish", "sid", F.col("_key").asc_nulls_last(), "epoch", "_rid").rowsBetween(Window.unboundedPreceding, 0)
        last = line.filter(F.col("_range") == cut[0]).withColumn("_spent", F.sum("size").over(queue) + F.lit(cut[1]))
        taken = line.filter(F.col("_range") < cut[0]).unionByName(last.filter(F.col("_spent") <= budget).drop("_spent"))
    copies = taken.groupBy("_rid").agg(F.count("*").alias("copies"))
    out = served.join(copies, "_rid", "left").withColumn("copies", F.coalesce("copies", F.lit(0)))
    return out.drop("_rid", "sid")


def mixed_documents(df: DataFrame, key: str = "doc_id", text: str = "text", source: str = "source", weights: Sequence[float] = WEIGHTS, share: float = 1.5) -> DataFrame:
    """The rows of ``df``, each as often as the mix takes it. Rows are told apart by 128 bits of all their columns."""
    columns = df.columns
    k1, k2, copies = (free_name(df, n) for n in ("k1", "k2", "copies"))
    keyed = df.withColumns({k1: F.xxhash64(*columns), k2: F.xxhash64(F.lit(1), *reversed(columns))})
    items = keyed.groupBy(F.col(k1).alias("k1"), F.col(k2).alias("k2")).agg(
        F.first(key).alias("_order"), F.first(source).alias("source"), F.sum(word_count(whole_text(text))).alias("size")
    )
    taken = fair_queue(items, "_order", weights, share).filter(F.col("copies") > 0).select(F.col("k1").alias(k1), F.col("k2").alias(k2), F.col("copies").cast("int").alias(copies))
    return keyed.join(taken, [k1, k2]).select(*columns, F.explode(F.sequence(F.lit(1), copies)).alias(copies)).drop(copies)


def op7_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents").select("doc_id", "source", word_count(whole_text("text")).alias("size"))
    out = fair_queue(docs, "doc_id")
    return out.select("doc_id", "size", "source_size", "target", (F.col("copies") * F.col("size")).cast("long").alias("taken"))


OP7_SQL = r"""
WITH d AS (
  SELECT doc_id, source, CAST(len(list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '')) AS BIGINT) AS size FROM documents
), s AS (
  SELECT source, CAST(sum(size) AS BIGINT) AS source_size, row_number() OVER (ORDER BY source NULLS LAST) AS sid FROM d GROUP BY source
), w AS (
  SELECT *, CASE (sid - 1) % 3 WHEN 0 THEN 3.0::DOUBLE WHEN 1 THEN 1.0::DOUBLE ELSE 2.0::DOUBLE END AS weight FROM s
), f AS (
  SELECT *, 2.0::DOUBLE * source_size AS most, 2.0::DOUBLE * source_size / weight AS full_at FROM w
), l AS (
  SELECT *, (1.5::DOUBLE * CAST(sum(source_size) OVER () AS DOUBLE) - coalesce(sum(most) OVER (ORDER BY full_at, sid ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0.0::DOUBLE))
            / sum(weight) OVER (ORDER BY full_at, sid ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS level FROM f
), t AS (
  SELECT *, CASE WHEN full_at > level THEN weight * (SELECT min(level) FROM l WHERE full_at > level) ELSE most END AS target FROM l
), c AS (
  SELECT d.doc_id, d.size, t.sid, t.target, e.epoch,
         (((d.doc_id % 2147483647) * 48271 % 2147483647) * 69621 + e.epoch * 7919) % 2147483647 AS place
  FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source CROSS JOIN (SELECT unnest([1, 2]) AS epoch) e
), q AS (
  SELECT *, CASE WHEN target > 0 THEN CAST(sum(size) OVER (PARTITION BY sid ORDER BY epoch, place, doc_id, size ROWS UNBOUNDED PRECEDING) AS DOUBLE) / target ELSE 0.0::DOUBLE END AS finish FROM c
), z AS (
  SELECT *, CAST(sum(size) OVER (ORDER BY finish, sid, doc_id, epoch ROWS UNBOUNDED PRECEDING) AS DOUBLE) AS spent FROM q
), k AS (
  SELECT doc_id, sid, count(*) AS copies FROM z WHERE spent <= 1.5::DOUBLE * (SELECT sum(size) FROM d) GROUP BY doc_id, sid
)
SELECT d.doc_id, d.size, t.source_size, t.target, CAST(d.size * coalesce(k.copies, 0) AS BIGINT) AS taken
FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source LEFT JOIN k ON k.doc_id = d.doc_id AND k.sid = t.sid
"""
