"""Connected components of a link table, by labels that spread to the smallest id with pointer jumping.

Only links are moved, never documents, and nothing is collected; each round is written to the shared folder.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import cut


def components(links: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(id, component): for every id in links (pairs of longs), the smallest id that links lead to.

    Each round, every node takes the smallest label among its neighbours' labels, then each label is replaced by that
    label's own label, so distances halve. Ends when a round changes nothing. A hub's labels are pre-aggregated.
    """
    both = links.select(F.col(a).alias("u"), F.col(b).alias("v")).where("u <> v")
    edges = cut(both.unionAll(both.select("v", "u")).distinct(), "links")
    label = cut(edges.groupBy("u").agg(F.least(F.col("u"), F.min("v")).alias("label")), "labels")
    while True:
        near = edges.join(label.select(F.col("u").alias("v"), "label"), "v").groupBy("u").agg(F.min("label").alias("near"))
        lower = label.join(near, "u").select("u", F.least("label", "near").alias("label"), F.col("label").alias("old"))
        of = lower.select(F.col("u").alias("label"), F.col("label").alias("jump"))
        new = cut(lower.join(of, "label").select("u", F.col("jump").alias("label"), (F.col("jump") != F.col("old")).alias("moved")), "labels")
        label = new.select("u", "label")
        if new.where("moved").isEmpty():
            return label.select(F.col("u").alias("id"), F.col("label").alias("component"))
