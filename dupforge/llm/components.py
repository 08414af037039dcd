"""Connected components of an undirected edge table by alternating star contractions.

Each round hooks every vertex to the smallest vertex it can see: first among its larger neighbours, then among
its smaller ones. Both halves are a map-side-combined ``min`` and a join. The edges of one vertex meet in one partition of
that join until the partition is larger than AQE's skew threshold; then AQE splits it, so a vertex with a third of all edges
is dealt over several tasks. Rounds grow with the logarithm of the longest path.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from dupforge.llm.scratch import stored


def _written(edges: DataFrame) -> tuple[DataFrame, tuple]:
    """The stored edges and their number and digest, taken while they are written."""
    seen = Observation()
    out = stored(edges.observe(seen, F.count(F.lit(1)).alias("n"), F.expr("bit_xor(xxhash64(a, b))").alias("x")), "edges")
    return out, (seen.get["n"], seen.get["x"])


def connected_components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(a, b) edges -> (node, root): every vertex with an edge and the smallest vertex of its component.

    Self loops and repeated edges are ignored, null ends dropped; an empty table gives an empty result.
    """
    e = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b").distinct()
    e, seen = _written(e)
    for _ in range(max_rounds):
        if seen[0] == 0:
            break
        both = e.union(e.select("b", "a"))
        low = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.where("b > a").join(low, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        least = large.groupBy("a").agg(F.min("b").alias("m"))
        hooked = large.join(least, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
        e, now = _written(hooked.union(least.select("a", F.col("m").alias("b"))).distinct())
        same, seen = now == seen, now
        if same:
            break
    else:
        raise RuntimeError("components did not settle")
    return e.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("root")).union(e.select("b", F.col("b").alias("c")).distinct())
