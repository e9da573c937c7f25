"""Connected components of link tables, by rounds of DataFrame joins."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from packdex.llm.common import cut

MOST_ROUNDS = 60


def components(links: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, component): the smallest node that each linked node reaches.

    ``links`` has two columns of one orderable type; direction, repeats, self-links and nulls don't matter. Nodes
    without a link to another node are left out. Each round hangs the larger neighbours of a node to its smallest
    neighbour (large star), then all its smaller neighbours (small star), until nothing changes; a node's many
    links are met by partial aggregates and joins, never gathered in one place.
    """
    edges = links.select(F.greatest(a, b).alias("hi"), F.least(a, b).alias("lo")).filter("hi > lo").distinct()
    edges, before = cut(edges), None
    for _ in range(MOST_ROUNDS):
        both = edges.union(edges.select(F.col("lo").alias("hi"), F.col("hi").alias("lo")))
        least = both.groupBy("hi").agg(F.min("lo").alias("m")).select("hi", F.least("hi", "m").alias("m"))
        large = both.join(least, "hi").filter("lo > hi").select(F.col("lo").alias("hi"), F.col("m").alias("lo")).filter("hi > lo").distinct()
        least = large.groupBy("hi").agg(F.min("lo").alias("m"))
        hung = large.join(least, "hi")
        small = hung.select(F.col("lo").alias("hi"), F.col("m").alias("lo")).filter("hi > lo").union(least.select("hi", F.col("m").alias("lo"))).distinct()
        edges = cut(small)
        now = edges.agg(F.count("*"), F.sum(F.xxhash64("hi", "lo").cast("decimal(38,0)"))).first()
        if now == before:
            break
        before = now
    else:
        raise RuntimeError("the components have not settled")
    return edges.select(F.col("hi").alias("node"), F.col("lo").alias("component")).union(edges.select(F.col("lo").alias("node"), F.col("lo").alias("component")).distinct())
