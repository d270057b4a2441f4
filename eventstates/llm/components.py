"""Connected components of a link table: smallest labels over links, with pointer jumping.

Each round has two joins of stored tables, so that Spark can split the rows of a hub, and an
aggregation with partial results. Labels only fall, so the sum of labels tells when they rest.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import drop_kept, keep


def connected_components(links: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """Links between whole numbers -> (node, root) of every node that has a link; root is the least node.

    The first column is the one whose nodes have few links each (at most one per tree, or per chunk). Its node and all
    it is linked to are first hung under the least of them, which leaves about one link per node.
    """
    given = links.select(F.col(a).cast("long").alias("u"), F.col(b).cast("long").alias("v")).filter("u <> v")
    near = given.groupBy("u").agg(F.collect_set("v").alias("vs"))
    hung = near.select(F.explode(F.array_union(F.array("u"), "vs")).alias("u"), F.least("u", F.array_min("vs")).alias("v"))
    pairs = hung.filter("u <> v").distinct()
    both = pairs.unionByName(pairs.select(F.col("v").alias("u"), F.col("u").alias("v"))).distinct()
    both = keep(both, "links")
    loops = both.select("u").distinct()
    reach = keep(both.unionByName(loops.select("u", F.col("u").alias("v"))), "links-loops")
    labels = keep(both.groupBy(F.col("u").alias("node")).agg(F.min("v").alias("m")).select("node", F.least("node", "m").alias("root")), "labels")
    drop_kept(both)
    total = _total(labels)
    while True:
        spread = reach.join(labels, reach["u"] == labels["node"]).groupBy(F.col("v").alias("node")).agg(F.min("root").alias("root"))
        spread = keep(spread, "labels")
        above = spread.select(F.col("node").alias("root"), F.col("root").alias("next"))
        jumped = keep(spread.join(above, "root").select("node", F.col("next").alias("root")), "labels")
        drop_kept(spread)
        drop_kept(labels)
        labels, before = jumped, total
        total = _total(labels)
        if total == before:
            drop_kept(reach)
            return labels


def _total(labels: DataFrame):
    return labels.agg(F.sum(F.col("root").cast("decimal(38,0)"))).first()[0]
