"""Connected components of an edge table, by alternating star contraction.

Edges are (a, b) with a > b in any orderable type. A round hangs every node's larger neighbours on its least neighbour,
then every node and its smaller neighbours on the least of them; the edges shrink to one star per component in a number
of rounds that grows with the logarithm of the longest path. Every round is written to the shared folder, and the
joins read written tables on both sides, so that nodes with very many edges are split by the planner.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from blockvar.llm.common import materialise


def _hang(pairs: DataFrame, keep: Column, own: bool) -> DataFrame:
    """Each v of a node u, on the least of u and its v; with ``own``, u itself too."""
    least = materialise(pairs.groupBy("u").agg(F.least(F.col("u"), F.min("v")).alias("m")), "components-least")
    hung = pairs.join(least.withColumnRenamed("u", "k"), F.col("u") == F.col("k")).where(keep).select(F.col("v").alias("a"), F.col("m").alias("b"))
    if own:
        hung = hung.unionByName(least.select(F.col("u").alias("a"), F.col("m").alias("b")))
    return hung.where(F.col("a") > F.col("b")).distinct()


def connected_components(edges: DataFrame, most_rounds: int = 40) -> DataFrame:
    """node, root for every node of an edge that is not the least of its component. Columns a and b; self-edges are ignored."""
    now = materialise(edges.where(F.col("a") != F.col("b")).select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "components")
    mark = None
    for _ in range(most_rounds):
        shape = now.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if shape == mark or shape[0] == 0:
            return now.select(F.col("a").alias("node"), F.col("b").alias("root"))
        mark = shape
        both = now.select(F.col("a").alias("u"), F.col("b").alias("v")).unionByName(now.select(F.col("b").alias("u"), F.col("a").alias("v")))
        large = materialise(_hang(both, F.col("v") > F.col("u"), False), "components-large")
        now = materialise(_hang(large.select(F.col("a").alias("u"), F.col("b").alias("v")), F.lit(True), True), "components-small")
    raise RuntimeError("components did not settle")
