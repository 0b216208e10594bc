"""Connected components of a links table, by rounds that contract it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stored


def components(links: DataFrame, kind: str = "long") -> DataFrame:
    """links(a, b) to (node, root): root is the least node reachable. Nodes without links don't occur.

    A round lets each node choose among itself and its neighbours; nodes with one choice become one, named by the
    least of them, and links within it vanish. First the least node is chosen, which settles stars in two rounds; then that with
    the least hash, anew in each round, which leaves an expected share of the nodes below one whatever the shape, so the
    number of rounds is logarithmic. The last node is chosen away in any round, so it always ends. Every round
    is written to the shared folder, so lost executors cost one round.
    """
    edges = stored(links.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "links")
    steps = []
    while edges.limit(1).count():
        both = edges.union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        if len(steps) < 2:
            named = both.groupBy("a").agg(F.least("a", F.min("b")).alias("name")).select(F.col("a").alias("node"), "name")
        else:
            rank = lambda c, k=len(steps): F.struct(F.xxhash64(F.lit(k), c).alias("h"), F.col(c).alias("n"))
            chosen = stored(both.groupBy("a").agg(F.least(rank("a"), F.min(rank("b")))["n"].alias("choice")).select(F.col("a").alias("node"), "choice"), "choices")
            named = chosen.join(chosen.groupBy("choice").agg(F.min("node").alias("name")), "choice").select("node", "name")
        named = stored(named, "names")
        steps.append(named)
        for end in ("a", "b"):
            edges = edges.join(named.select(F.col("node").alias(end), F.col("name").alias(f"_{end}")), end)
        edges = stored(edges.where("_a <> _b").select(F.least("_a", "_b").alias("a"), F.greatest("_a", "_b").alias("b")).distinct(), "links")
    if not steps:
        return edges.select(F.col("a").alias("node"), F.col("b").alias("root"))
    labels = steps.pop().withColumnRenamed("name", "root")
    while steps:
        # Names of a round are nodes of the next one, unless all their links have vanished.
        after = labels.select(F.col("node").alias("name"), "root")
        labels = stored(steps.pop().join(after, "name", "left").select("node", F.coalesce("root", "name").alias("root")), "labels")
    return labels
