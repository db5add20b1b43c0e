"""Connected components of a link table, by rounds of joins over written tables."""

from __future__ import annotations

from itertools import count

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import workspace, written


def connected_components(links: DataFrame) -> DataFrame:
    """node, component (the smallest node reachable) for every node of links(a, b).

    Each round hands every node the smallest label among its neighbours, lowers the label of its old
    label's node too, so that whole regions move at once, and then follows labels of labels: a path
    of n nodes takes about log n rounds, however its ids lie.  Labels only fall, so the rounds end;
    without a change they are right.  They are written to the shared folder after each round.
    Aggregates combine before the shuffle, so a node with very many links is no bottleneck.
    """
    spark, where = links.sparkSession, workspace(links.sparkSession)
    pairs = links.where("a <> b").select("a", "b")
    both = written(pairs.union(pairs.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), f"{where}/links")
    labels = written(both.groupBy(F.col("a").alias("node")).agg(F.least(F.min("b"), F.first("a")).alias("component")), f"{where}/labels-0")
    for k in count(1):
        near = both.join(labels, both.b == labels.node).groupBy("a").agg(F.min("component").alias("near"))
        met = labels.join(near, labels.node == near.a).select("node", F.least("component", "near").alias("met"), F.col("component").alias("old"))
        hooks = met.where("met < old").select(F.col("old").alias("root"), F.col("met").alias("label"))
        roots = labels.select(F.col("node").alias("root"), F.col("component").alias("label")).union(hooks).groupBy("root").agg(F.min("label").alias("root_label"))
        after = met.join(roots, met.met == roots.root).select("node", F.least("met", "root_label").alias("component"), "old")
        labels_ = written(after, f"{where}/labels-{k}")
        if labels_.where("component <> old").isEmpty():
            return labels_.select("node", "component")
        labels = labels_.select("node", "component")
