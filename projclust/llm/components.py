"""Connected components of an edge table, on the executors only.

Alternates two contractions of the edge set (every node links its larger neighbours to
its smallest neighbour, then its smaller neighbours to the smallest) until the edges
form stars. Each round is written to the shared folder, so lineage stays short and a
lost executor repeats one round. The number of rounds grows with the logarithm of the
graph, no node's neighbours are gathered: minima are aggregated, then joined back.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from projclust.session import written


def _shrink(edges: DataFrame) -> DataFrame:
    both = edges.select("a", "b").union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    low = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
    large = both.where("b > a").join(low, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
    low = large.groupBy("a").agg(F.min("b").alias("m"))
    small = large.join(low, "a").select(F.when(F.col("b") == F.col("m"), F.col("a")).otherwise(F.col("b")).alias("a"), F.col("m").alias("b"))
    return small.where("a <> b").distinct()


def _stars(edges: DataFrame) -> bool:
    """Whether every node has one smaller neighbour and no larger one, or none smaller."""
    ends = edges.select(F.col("a").alias("node"), F.lit(1).alias("up"), F.lit(0).alias("down")).union(edges.select("b", F.lit(0), F.lit(1)))
    per = ends.groupBy("node").agg(F.sum("up").alias("up"), F.max("down").alias("down"))
    return per.agg(F.count_if((F.col("up") > 1) | ((F.col("up") == 1) & (F.col("down") == 1)))).first()[0] == 0


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """``node, root``: for each node of an edge table ``a, b`` (longs, a <> b) the
    smallest node it reaches. Nodes without an edge don't appear; duplicate and reversed
    edges are allowed; an empty table gives no rows."""
    edges = written(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "edges")
    for _ in range(max_rounds):
        if _stars(edges):
            break
        edges = written(_shrink(edges), "edges")
    else:
        raise RuntimeError("components did not settle")
    return edges.select(F.col("a").alias("node"), F.col("b").alias("root")).union(edges.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())
