"""Connected components of a link table, by rounds of smallest-label spreading and pointer jumping."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import runtime


def connected_components(links: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, label) for every node of a materialised link table; label is the smallest node reachable.

    Each round takes the smallest label among a node's neighbours and then that label's own label, so a
    chain of n links needs about log n rounds. Rounds are written to the shared folder; nothing but the
    count of changed rows reaches the driver. Minima combine before the shuffle, so hubs don't skew it.
    """
    both = links.select(F.col(a).alias("node"), F.col(b).alias("other")).union(links.select(F.col(b), F.col(a)))
    both = both.where("node <> other").distinct()
    labels = runtime.materialise(both.groupBy("node").agg(F.least(F.col("node"), F.min("other")).alias("label")), "labels")
    while True:
        spread = both.join(labels.select(F.col("node").alias("other"), "label"), "other").groupBy("node").agg(F.min("label").alias("near"))
        best = labels.join(spread, "node").select("node", F.least("label", "near").alias("via"), F.col("label").alias("old"))
        up = labels.select(F.col("node").alias("via"), F.col("label").alias("top"))
        new = runtime.materialise(best.join(up, "via").select("node", F.least("via", "top").alias("label"), "old"), "labels")
        if not new.where("label <> old").limit(1).count():
            return new.select("node", "label")
        labels = new.select("node", "label")
