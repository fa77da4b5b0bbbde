"""Connected components of a link table, by alternating star contractions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from identity_link.llm.blocks import ensure_checkpoint_dir


def _stars(edges: DataFrame, hub: str, leaf: str) -> DataFrame:
    least = edges.groupBy(hub).agg(F.min(leaf).alias("m"))
    return edges.join(least.withColumn("m", F.least("m", hub)), hub)


def components(links: DataFrame, most: int = 50) -> DataFrame:
    """(node, label) for every node of ``links`` (a, b); the label is the smallest node reachable.

    Each round replaces links by links to smaller neighbours; the number of rounds grows with the logarithm of the
    longest path. The aggregates are partial and the joins can be split, so hubs don't stall a task.
    """
    ensure_checkpoint_dir(links.sparkSession)
    edges = links.select(F.greatest("a", "b").alias("v"), F.least("a", "b").alias("u")).where("u < v").distinct()
    edges = edges.checkpoint()
    state = None
    for _ in range(most):
        both = edges.unionByName(edges.select(F.col("u").alias("v"), F.col("v").alias("u")))
        # large star: every larger neighbour of a hub goes to the hub's smallest neighbour
        large = _stars(both.select(F.col("v").alias("h"), F.col("u").alias("l")), "h", "l").where("l > h").select(F.col("l").alias("v"), F.col("m").alias("u"))
        # small star: every smaller neighbour and the hub itself go to the smallest
        small = _stars(large.where("u < v").distinct().select(F.col("v").alias("h"), F.col("u").alias("l")), "h", "l")
        edges = small.select(F.col("l").alias("v"), F.col("m").alias("u")).unionByName(small.select(F.col("h").alias("v"), F.col("m").alias("u"))).where("u < v").distinct().checkpoint()
        now = edges.agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("h")).first()
        if state == now:
            break
        state = now
    else:
        raise RuntimeError("components did not settle")
    labels = edges.groupBy("v").agg(F.min("u").alias("label")).withColumnRenamed("v", "node")
    roots = edges.select(F.col("u").alias("node")).distinct().withColumn("label", F.col("node"))
    return labels.unionByName(roots)
