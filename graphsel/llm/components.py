"""Connected components of links by contraction; nothing goes to the driver but whether links are left."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsel.runtime import materialize


#: Links that a task of a round holds, about.
TASK_LINKS = 5000


def connected_components(links: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """``node, component`` for every node of ``links``; the component is its smallest node.

    Each round maps a node to the smallest of itself and its neighbours, and follows that map twice
    more; then links are drawn between what their ends map to, and those inside one node are gone. A
    star is done in one round, a chain in a number of rounds that grows with its logarithm. The smallest
    node of a component always stays itself. Sums before the exchange and the adaptive skew join take
    care of nodes with very many links. A round writes its maps and the links that are left, as many
    files as these are worth; the last maps are joined once there are none.
    """
    ends = links.select(F.least(a, b).alias("a"), F.greatest(a, b).alias("b"))
    left = materialize(ends.where("a <> b").distinct(), "links")
    most = int(left.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    maps: list[DataFrame] = []
    number = left.count()
    while number or not maps:
        tasks = min(most, max(4, number // TASK_LINKS))
        both = left.select(F.col("a").alias("node"), F.col("b").alias("other")).union(left.select("b", "a"))
        labels = both.groupBy("node").agg(F.min("other").alias("low")).select("node", F.least("node", "low").alias("component"))
        for _ in range(2):  # written each time, so that the join on a component that very many nodes have is split
            labels = materialize(labels.coalesce(tasks), "labels")
            step = labels.select(F.col("node").alias("at"), F.col("component").alias("to"))
            labels = labels.join(step, F.col("component") == F.col("at")).select("node", F.col("to").alias("component"))
        labels = materialize(labels.coalesce(tasks), "labels")
        maps.append(labels)
        ta, tb = labels.toDF("na", "la"), labels.toDF("nb", "lb")
        drawn = left.join(ta, F.col("a") == F.col("na")).join(tb, F.col("b") == F.col("nb")).where("la <> lb")
        left = materialize(drawn.select(F.least("la", "lb").alias("a"), F.greatest("la", "lb").alias("b")).distinct().coalesce(tasks), "links")
        number = left.count()
    out = maps[0]
    for step in maps[1:]:
        at = step.select(F.col("node").alias("at"), F.col("component").alias("to"))
        out = out.join(at, F.col("component") == F.col("at"), "left").select("node", F.coalesce("to", "component").alias("component"))
    return out
