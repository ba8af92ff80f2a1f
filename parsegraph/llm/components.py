"""Connected components of a link table: labels fall to the smallest id in rounds, with pointer jumping.

Each round is two keyed joins and a partial aggregate; rounds end when no label changes. Labels are cut with
``checkpoint`` so that a lost executor costs one round. Nothing but one count a round reaches the driver.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut


def connected_components(links: DataFrame) -> DataFrame:
    """links(a long, b long) -> (node, label): label is the smallest node reachable. Null ends are dropped."""
    pairs = links.select("a", "b").where("a is not null and b is not null and a <> b")
    both = cut(pairs.union(pairs.select("b", "a")).distinct().toDF("node", "other"))
    labels = both.groupBy("node").agg(F.least(F.min("other"), F.col("node")).alias("label"))
    labels = cut(labels)
    while True:
        near = both.join(labels.toDF("other", "label"), "other").groupBy("node").agg(F.min("label").alias("near"))
        lower = labels.join(near, "node").select("node", "label", F.least("label", "near").alias("next"))
        # a giant component has one label: its rows meet one row of the other side, and a skewed join deals them out
        lower = cut(lower.join(labels.toDF("next", "far"), "next").select("node", "label", F.least("next", "far").alias("next")))
        if lower.where("label <> next").limit(1).count() == 0:
            return lower.select("node", F.col("next").alias("label"))
        labels = lower.select("node", F.col("next").alias("label"))
