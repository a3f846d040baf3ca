"""Connected components by DataFrame joins: no vertex, edge or component ever goes to the driver."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from reclink.sources import shared


def components(edges: DataFrame, max_rounds: int | None = None) -> DataFrame:
    """``edges`` (u, v of any one id type) -> (node, root): the smallest node that each node reaches.

    Each round moves edges in two steps: each node's larger neighbours to its smallest one, then each node and its
    smaller neighbours to the smallest of these.  Components stay whole, edges never grow in number, and the rounds
    grow with the square of a component's logarithm at most.  They end when every node hangs on a root, so no component
    is left in parts; with ``max_rounds`` it is an error to need more.  Edges are written to the shared folder each
    round, and those of the round before deleted.  Nulls and loops are ignored; no edges give no rows.
    """
    stars = shared.materialize(edges.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), "edges")
    done = 0
    while True:
        low = stars.groupBy("u").agg(F.count("*").alias("n"), F.min("v").alias("m"))
        unsettled = low.where("n > 1").select("u").union(low.join(stars.select(F.col("v").alias("u")), "u", "left_semi").select("u"))
        if unsettled.limit(1).count() == 0:
            break
        if max_rounds is not None and done >= max_rounds:
            raise RuntimeError(f"components are not whole after {max_rounds} rounds")
        both = stars.union(stars.select("v", "u"))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = shared.materialize(both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct(), "edges")
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").where("v <> m").select("v", "m").union(least.select("u", "m"))
        before, stars, done = stars, shared.materialize(small.toDF("u", "v").distinct(), "edges"), done + 1
        shared.discard(before)
        shared.discard(large)
    return stars.select(F.col("u").alias("node"), F.col("v").alias("root")).union(stars.select("v", "v").distinct())
