"""Connected components of a link table, all in joins; nothing is gathered in one task or on the driver."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from topicforge.plans.lineage import cut


def connected_components(links: DataFrame, a: str = "a", b: str = "b", rounds: int = 60) -> DataFrame:
    """(node, root) of every linked node but the roots: root is the least node that links reach.

    Each round hooks every node under its least smaller neighbour, links the
    other neighbours to that one, and then lets parents give way to
    grandparents, so long chains shrink by half.  Both sides of each join are
    read from a checkpoint and exchanged anew, so that Spark can split the
    partitions of a node with very many links.
    """
    pair = links.select(F.least(a, b).alias("parent"), F.greatest(a, b).alias("node")).filter("parent < node").distinct()
    edges = cut(pair)
    size = edges.count()
    for _ in range(rounds):
        if not size:
            break
        least = cut(edges.groupBy("node").agg(F.min("parent").alias("top")))
        n_least = least.count()
        # other parents of a node meet its least parent
        hooked = edges.join(least, "node").filter("parent != top").select(F.col("parent").alias("node"), F.col("top").alias("parent"))
        up = least.select(F.col("node").alias("parent"), F.col("top").alias("above"))
        jumped = least.select("node", F.col("top").alias("parent")).join(up, "parent", "left")
        raised = jumped.select("node", F.coalesce("above", "parent").alias("parent"), F.col("above").isNotNull().alias("moved"))
        step = cut(raised.unionByName(hooked.withColumn("moved", F.lit(True))))
        moved = step.filter("moved").limit(1).count()
        edges = step.select("node", "parent")
        if not moved and n_least == size:
            break
        edges = cut(edges.distinct())
        size = edges.count()
    else:
        raise RuntimeError("components did not settle")
    return edges.select("node", F.col("parent").alias("root"))
