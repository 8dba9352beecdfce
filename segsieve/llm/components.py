"""Connected components of a graph whose edges are a table: smallest labels spread, and labels of labels shorten the way."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from segsieve.llm.common import passing, written

#: A vertex of more edges is a hub, and of more than so many where else there were over `HUBS` of them: hubs' labels are sent to the edges, not the edges to one task.
HUB = 10_000
HUBS = 100_000


def components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(v, label): the smallest vertex that each vertex of an edge can reach. Null ends are ignored; an empty table gives no rows.

    Each round takes the smallest label among a vertex and its neighbours, then that label's own label, and is written to the shared
    folder, so that the plan stays short and a lost executor costs one round at most. The number of rounds follows the logarithm of
    the longest path for usual graphs. Minima are taken in part before the exchange, so a hub's neighbours cost one row a task.
    """
    with passing(edges.sparkSession) as kept:
        return kept(_spread(edges, a, b)).select("v", "label")


def _spread(edges: DataFrame, a: str, b: str) -> DataFrame:
    ends = edges.select(F.col(a).alias("v"), F.col(b).alias("w")).where("v is not null and w is not null")
    both = written(ends.union(ends.select(F.col("w").alias("v"), F.col("v").alias("w"))).distinct(), "edges")
    start = both.groupBy("v").agg(F.min("w").alias("w"), F.count(F.lit(1)).alias("degree"))
    labels = written(start.select("v", F.least("v", "w").alias("label"), (F.col("degree") > max(HUB, both.count() // HUBS)).alias("hub")), "labels")
    hubs = F.broadcast(labels.where("hub").select(F.col("v").alias("w")))
    some = labels.where("hub").limit(1).count() > 0
    spokes, usual = (both.join(hubs, "w", "left_semi"), both.join(hubs, "w", "left_anti")) if some else (None, both)
    while True:
        held = labels.select(F.col("v").alias("w"), "label", "hub")
        near = usual.join(held.select("w", "label"), "w").select("v", "label")
        if some:
            near = near.unionByName(spokes.join(F.broadcast(held.where("hub").select("w", "label")), "w").select("v", "label"))
        least = near.groupBy("v").agg(F.min("label").alias("near"))
        spread = written(labels.join(least, "v").select("v", F.col("label").alias("old"), F.least("label", "near").alias("label"), "hub"), "spread")
        if not spread.where("label < old").limit(1).count():
            return spread
        up = spread.select(F.col("v").alias("label"), F.col("label").alias("higher"))
        labels = written(spread.join(up, "label", "left").select("v", F.least("label", F.coalesce("higher", "label")).alias("label"), "hub"), "labels")
