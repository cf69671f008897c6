"""Connected components of a graph given as links, by rounds of star contraction.

Each round moves links to smaller ends in two half-steps (larger neighbours to the smallest neighbour, then
smaller neighbours likewise) until every member links straight to the smallest member of its component.
Minima are pre-aggregated where the links lie; each round is materialised in the shared checkpoint folder.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common


def _half(links: DataFrame, both_ways: bool) -> DataFrame:
    if both_ways:
        links = links.unionByName(links.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = links.groupBy("u").agg(F.min("v").alias("m")).withColumn("m", F.least("m", "u"))
    joined = links.join(least.withColumnRenamed("u", "_u"), F.col("u") == F.col("_u"))
    if both_ways:
        moved = joined.where(F.col("v") > F.col("u")).select(F.col("v").alias("u"), F.col("m").alias("v"))
    else:
        pairs = F.array(F.struct(F.col("v").alias("u"), F.col("m").alias("v")), F.struct(F.col("u").alias("u"), F.col("m").alias("v")))
        moved = joined.select(F.explode(pairs).alias("p")).select("p.u", "p.v")
    return moved.where(F.col("u") != F.col("v")).distinct()


def _sum(links: DataFrame):
    row = links.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
    return row[0], row[1]


def connected_components(links: DataFrame) -> DataFrame:
    """(u, v) links, in any direction and repeated or not -> (node, component), the component's smallest node.

    Nodes without links, or linked to themselves alone, are not in the result.
    """
    links = links.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).where(F.col("u") != F.col("v")).distinct()
    links = common.cut(links)
    seen = _sum(links)
    while seen[0]:
        links = common.cut(_half(_half(links, True), False))
        now = _sum(links)
        if now == seen:
            break
        seen = now
    roots = links.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct()
    return links.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(roots)
