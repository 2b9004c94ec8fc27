"""Connected components of a link table, without collecting anything."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from private_series.llm.common import store


def connected_components(links: DataFrame) -> DataFrame:
    """(node, label): label is the smallest node reachable; nodes without links are absent.

    links: columns a and b of one orderable type; direction, repeats and self-links don't matter.
    Each round takes the least label among neighbours, hooks the old label's tree onto it, and
    halves the paths, so the number of rounds is logarithmic in the longest chain.  The state is
    written to the shared folder each round.  Hot labels meet one row of the other side in joins,
    which can be split; sums over them are combined before the shuffle.
    """
    both = links.select("a", "b").union(links.select(F.col("b").alias("a"), F.col("a").alias("b")))
    edges = store(both.distinct(), "links")
    state = store(edges.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("node"), F.least("a", "m").alias("label")), "labels")
    while True:
        near = edges.join(state.select(F.col("node").alias("b"), "label"), "b").groupBy("a").agg(F.min("label").alias("near")).withColumnRenamed("a", "node")
        seen = state.join(near, "node").select("node", "label", F.least("label", "near").alias("near"))
        hooks = seen.groupBy("label").agg(F.min("near").alias("hook"))
        step = seen.join(hooks, "label").select("node", F.col("label").alias("was"), F.least("near", "hook").alias("label"))
        step = store(step, "labels")
        roots = step.select(F.col("node").alias("label"), F.col("label").alias("root"))
        after = store(step.join(roots, "label").select("node", "was", F.col("root").alias("label")), "labels")
        if after.where("label <> was").isEmpty():
            return after.select("node", "label")
        state = after.select("node", "label")
