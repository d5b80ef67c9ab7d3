"""Connected components with joins and aggregates only; every round ends in the shared folder."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialize


def components(edges: DataFrame) -> DataFrame:
    """(node, root) for every node of `edges` (a, b: long, in one direction): root is the smallest node reachable.

    Each round sends every node the smallest root among its neighbours, hangs the roots themselves under what
    their nodes found, and halves the paths. Roots only fall, so the rounds end; a chain of n nodes takes about
    log n of them. All steps are joins and partial aggregates, so a hub is spread like any skewed key. Loops
    and repeated edges do no harm; no edges give no rows; null ends are dropped.
    """
    edges = edges.select(F.col("a").cast("bigint").alias("a"), F.col("b").cast("bigint").alias("b")).where("a <> b").distinct()
    both = materialize(edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))), "edges")
    label = materialize(both.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("m")).select("node", F.least("node", "m").alias("root")), "roots")
    while True:
        heard = both.join(label.select(F.col("node").alias("b"), "root"), "b").groupBy(F.col("a").alias("node")).agg(F.min("root").alias("heard"))
        step = label.join(heard, "node").select("node", "root", F.least("root", "heard").alias("low"))
        hung = step.groupBy(F.col("root").alias("node")).agg(F.min("low").alias("hung"))
        step = materialize(
            step.join(hung, "node", "left").select("node", F.col("root").alias("old"), F.least("low", F.coalesce("hung", "low")).alias("root")), "roots"
        )
        jump = step.select(F.col("node").alias("root"), F.col("root").alias("far"))
        moved = materialize(step.join(jump, "root").select("node", "old", F.least("root", "far").alias("root")), "roots")
        if moved.where("root <> old").isEmpty():
            return moved.select("node", "root")
        label = moved.select("node", "root")
