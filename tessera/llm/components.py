"""Connected components of a table of links, by rounds of label passing and jumping; nothing is collected.

Each round, a row's label becomes the least label among it and its neighbours, and then that label's own label. Both are
grouped minima with partial sums before the shuffle, so rows with many links don't land in one task, and the number of
rounds grows with the logarithm of a component's diameter rather than with the diameter.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tessera.llm.common import materialize


def components(links: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, component) of every node in a link; component is its least reachable node. Links with a null end count for nothing."""
    ends = links.select(F.col(a).alias("u"), F.col(b).alias("v")).filter("u is not null and v is not null and u <> v")
    edges = materialize(ends.unionAll(ends.select(F.col("v").alias("u"), F.col("u").alias("v"))).distinct())
    labels = materialize(edges.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("node"), F.least("u", "m").alias("component")))
    while True:
        near = edges.join(labels.select(F.col("node").alias("v"), "component"), "v").groupBy(F.col("u").alias("node")).agg(F.min("component").alias("near"))
        passed = labels.join(near, "node").select("node", F.col("component").alias("old"), F.least("component", "near").alias("component"))
        # What a label's own node has learned counts for all that bear the label: a larger label hooks onto the smaller one.
        hooks = passed.filter("component < old").groupBy(F.col("old").alias("node")).agg(F.min("component").alias("hook"))
        hooked = passed.join(hooks, "node", "left").select("node", "old", F.least("component", F.coalesce("hook", "component")).alias("component"))
        roots = hooked.select(F.col("node").alias("component"), F.col("component").alias("root"))
        stepped = materialize(hooked.join(roots, "component", "left").select("node", "old", F.least("component", F.coalesce("root", "component")).alias("component")))
        labels = stepped.select("node", "component")
        if stepped.filter("component < old").isEmpty():
            return labels
