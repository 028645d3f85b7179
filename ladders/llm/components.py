"""Connected components of a link table, by smallest label, without the driver."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import durable


def components(links: DataFrame) -> DataFrame:
    """(id, component): the smallest id reachable, for every id in ``links(a, b)``.

    Each round, every node takes the smallest label among itself and its neighbours,
    and then the label of that label (pointer jumping), so long chains shrink by a
    constant factor per round instead of by one step. Rounds end when no label moves.
    Each round's labels are kept in the shared folder, so lineage stays short and a
    lost executor costs one round. A node with very many neighbours is no hot task:
    minima are pre-aggregated before they are shuffled.
    """
    edges = durable(links.select("a", "b").union(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).where("a <> b").distinct())
    labels = durable(edges.groupBy(F.col("a").alias("id")).agg(F.min("b").alias("near")).select("id", F.least("id", "near").alias("component")))
    while True:
        heard = edges.join(labels, edges.b == labels.id).groupBy("a").agg(F.min("component").alias("heard"))
        better = labels.join(heard, labels.id == heard.a, "left").select("id", F.col("component").alias("was"), F.least("component", F.coalesce("heard", "component")).alias("component"))
        # hooking: the old label's own node learns the smaller label too
        hooks = better.where("component < was").groupBy(F.col("was").alias("id")).agg(F.min("component").alias("hook"))
        hooked = better.join(hooks, "id", "left").select("id", "was", F.least("component", F.coalesce("hook", "component")).alias("component"))
        jump = hooked.select(F.col("id").alias("root"), F.col("component").alias("root_label"))
        jumped = hooked.join(jump, hooked.component == jump.root, "left").select("id", "was", F.least("component", F.coalesce("root_label", "component")).alias("component"))
        new = durable(jumped)
        moved = new.where("component <> was").limit(1).count()
        labels = new.select("id", "component")
        if not moved:
            return labels
