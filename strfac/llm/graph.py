"""Connected components by joins: least labels of neighbours, then labels of labels, until nothing changes."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from strfac.llm.common import reliable


def components(edges: DataFrame) -> DataFrame:
    """(node, component) for every node of ``edges`` (a, b); component: the least node that it reaches.

    Nodes meet their neighbours' labels in joins of written tables, so that a node with very many neighbours is dealt
    out over tasks; minima are taken before and after each shuffle.
    """
    both = reliable(edges.select("a", "b").union(edges.select("b", "a")).where("a <> b").distinct())
    labels = reliable(both.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("m")).select("node", F.least("node", "m").alias("component")))
    while True:
        heard = both.join(labels, both["b"] == labels["node"]).groupBy("a").agg(F.min("component").alias("heard"))
        hooked = reliable(labels.join(heard, labels["node"] == heard["a"], "left").select("node", F.col("component").alias("old"), F.least("component", "heard").alias("component")))
        parents = hooked.select(F.col("node").alias("parent"), F.col("component").alias("grand"))
        jumped = reliable(hooked.join(parents, hooked["component"] == parents["parent"], "left").select("node", "old", F.least("component", "grand").alias("component")))
        labels = jumped.select("node", "component")
        if jumped.where("component <> old").isEmpty():
            return labels
