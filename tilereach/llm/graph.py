"""Connected components of an edge list that is never gathered in one place."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut_lineage


def connected_components(edges: DataFrame) -> DataFrame:
    """(node, component) for every node of ``edges`` (src, dst); component is the least node of its part.

    Labels only fall: each round takes the least label among the neighbours and then
    the label of the label, so long chains halve. Minima are formed before rows are
    dealt, so a node with very many edges costs one row a task. Each round is
    written to the shared checkpoint folder.
    """
    both = cut_lineage(edges.select("src", "dst").unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).filter("src <> dst").distinct())
    labels = both.groupBy(F.col("src").alias("node")).agg(F.min("dst").alias("least")).select("node", F.least("node", "least").alias("component"))
    labels = cut_lineage(labels)
    while True:
        heard = both.join(labels.withColumnRenamed("node", "src"), "src").groupBy(F.col("dst").alias("node")).agg(F.min("component").alias("heard"))
        fallen = labels.join(heard, "node").select("node", F.col("component").alias("was"), F.least("component", "heard").alias("component"))
        jump = labels.select(F.col("node").alias("component"), F.col("component").alias("further"))
        after = cut_lineage(fallen.join(jump, "component", "left").select("node", "was", F.least("component", F.coalesce("further", "component")).alias("component")))
        labels = after.select("node", "component")
        if after.filter("component < was").isEmpty():
            return labels
