"""Connected components of a table of links, by alternating contraction: no links or labels reach the driver."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .frames import spread_join, stash


def _digest(edges: DataFrame) -> tuple[int, int]:
    row = edges.agg(F.count("*"), F.bit_xor(F.xxhash64("u", "v"))).first()
    return row[0], row[1] or 0


def components(links: DataFrame, most_rounds: int = 60) -> DataFrame:
    """(node, root): for each node of links(a, b), the smallest node of its component; a node without link to another is left out.

    A round hangs the larger neighbours of each node on its smallest neighbour, then each node and its smaller neighbours on the smallest
    of them. Both steps keep components, and when nothing changes every component is a star. Minima are aggregated before the shuffle and
    looked up by spread_join, which deals the neighbours of a node that has very many (a star's centre) over many tasks. Links of a node to itself,
    repeated links and links with a null end are dropped; without links there are no rows.
    """
    edges = links.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).filter("a is not null and b is not null and a != b").distinct()
    edges = stash(edges, "links")
    before = _digest(edges)
    for _ in range(most_rounds):
        if not before[0]:
            break
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"), F.count("*").alias("n"))
        large = spread_join(both, least, ["u"], "n", most_rows=2 * before[0]).filter("v > u and v != m").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("n"))
        small = spread_join(large, least, ["u"], "n", most_rows=2 * before[0]).filter("v != m").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(least.select("u", F.col("m").alias("v"))).distinct()
        edges = stash(small, "links")
        now = _digest(edges)
        if now == before:
            break
        before = now
    else:
        raise RuntimeError(f"components have not settled in {most_rounds} rounds")
    return edges.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(edges.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())
