"""Connected components by alternating star contractions, as DataFrame joins.

Each round joins the edges with the least neighbour of every node, an aggregate that is combined
before its shuffle, so a node with very many edges only makes one large join partition, which
adaptive execution splits. Rounds are few (logarithmic) and each one is a table in the shared
folder, of no more files than its edges need; neither edges nor labels ever reach the driver.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .work import cut, drop

#: edges of a file of a round, about
FILE_EDGES = 200_000


def _state(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v") % 1_000_000_007)).first())


def components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, root) for every node of a link between different nodes; root is the least node reachable.

    Nulls on either side, loops and repeated links are ignored; an empty input gives an empty table.
    """
    x, y = F.col(a), F.col(b)
    now = cut(edges.select(F.greatest(x, y).alias("u"), F.least(x, y).alias("v")).where(x.isNotNull() & y.isNotNull() & (x != y)).distinct(), "edges")
    before, state = None, _state(now)
    while state != before and state[0]:
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").where("v != m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        files = max(1, -(-state[0] // FILE_EDGES))  # a round never has more edges than the one before
        after = cut(small.unionByName(least.select("u", F.col("m").alias("v"))).distinct().coalesce(files), "edges")
        drop(now)
        now, before, state = after, state, _state(after)
    stars = now.select(F.col("u").alias("node"), F.col("v").alias("root"))
    return stars.unionByName(now.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())
