"""Connected components of a link table by least-label spreading with label jumping."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from llm.common import joined, materialise, remove


def components(links: DataFrame, name: str = "components") -> DataFrame:
    """``links(a, b)`` of longs to ``(node, label)``, the label being the least node that is reachable.

    Each round sends every node's label over its links, keeps the least, then jumps to the label's own label, so that
    the number of rounds grows with the logarithm of the longest path. Both sides of each join are written tables, so a
    node with very many links is a skewed join that adaptive execution splits. Null ends are no links.
    """
    links = links.where("a is not null and b is not null and a <> b")
    both = materialise(links.select("a", "b").union(links.select(F.col("b"), F.col("a"))), f"{name}-links")
    labels = materialise(both.groupBy(F.col("a").alias("node")).agg(F.least(F.min("b"), F.first("a")).alias("label")), f"{name}-labels")
    total = lambda table: table.agg(F.sum(F.col("label").cast("decimal(20,0)"))).first()[0]  # noqa: E731  # labels only ever fall
    while True:
        sent = joined(both, labels.withColumnsRenamed({"node": "a"}), "a").select(F.col("b").alias("node"), "label")
        least = materialise(sent.union(labels).groupBy("node").agg(F.min("label").alias("label")), f"{name}-labels")
        up = least.select(F.col("node").alias("label"), F.col("label").alias("up"))
        jumped = materialise(joined(least, up, "label").select("node", F.col("up").alias("label")), f"{name}-labels")
        changed = total(jumped) != total(labels)
        remove(labels)
        remove(least)
        labels = jumped
        if not changed:
            remove(both)
            return labels
