"""Connected components by label propagation with pointer jumping, all in DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from streamsel.llm.common import stash


def connected_components(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """(node, component) for every node of `edges` (src, dst): component is the smallest node
    that is reachable. Each round takes the least label of all neighbours, then the label of
    that label; rounds grow with the logarithm of the diameter. Labels are written to the
    shared folder each round. A node with very many links is split by the adaptive join,
    as both its sides come straight from exchanges."""
    links = stash(edges.select("src", "dst").where("src <> dst").distinct(), "links")
    both = links.unionByName(links.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    labels = stash(both.groupBy(F.col("src").alias("node")).agg(F.least(F.col("src"), F.min("dst")).alias("label")).select("node", "label"), "labels")
    for _ in range(most_rounds):
        heard = both.join(labels.hint("merge"), F.col("src") == F.col("node")).groupBy("dst").agg(F.min("label").alias("heard"))
        best = stash(labels.join(heard.hint("merge"), F.col("node") == F.col("dst")).select("node", "label", F.least("label", "heard").alias("best")), "best")
        jump = best.select(F.col("node").alias("via"), F.col("best").alias("far"))
        nearer = stash(best.join(jump.hint("merge"), F.col("best") == F.col("via")).select("node", F.least("best", "far").alias("label"), (F.least("best", "far") < F.col("label")).alias("moved")), "labels")
        labels = nearer.select("node", "label")
        if nearer.where("moved").isEmpty():
            return labels.select("node", F.col("label").alias("component"))
    raise RuntimeError("components did not settle")
