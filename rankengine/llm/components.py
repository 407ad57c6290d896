"""Connected components of links between ids, by label propagation with shortcuts.

Every round gives each id the smallest label among its neighbours' and then jumps to the
label's own label, so the rounds follow the logarithm of the longest chain. Each round first
collects the driver's garbage and is written to the shared folder; only the number of changed
labels comes to the driver. Ids with very many links and labels of very many ids are joined by
broadcast, so no task gets them whole.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import HOT_ROWS, join_facts, materialize, tidy


def components(links: DataFrame, rows: int | None = None, max_rounds: int = 60) -> DataFrame:
    """(id, label) of every id in `links(a, b)`; the label is the smallest id that it reaches.

    `rows`: about how many links there are.
    """
    both = links.select("a", "b").unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).where("a <> b").distinct()
    both = materialize(both, "links", rows and 2 * rows)
    labels = materialize(both.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("label")).withColumnRenamed("a", "id"), "labels", rows)
    n = 2 * rows if rows is not None else both.count()
    for _ in range(max_rounds):
        tidy(links.sparkSession)
        near = join_facts(both, labels.select(F.col("id").alias("b"), F.col("label").alias("other")), "b", n).groupBy("a").agg(F.min("other").alias("other"))
        lower = labels.join(near, labels["id"] == near["a"]).select("id", F.col("label").alias("old"), F.least("label", "other").alias("label"))
        # The id that gives its name to a label may itself have a smaller one by now.
        jump = lower.groupBy("old").agg(F.min("label").alias("hop"))
        if n > HOT_ROWS:
            lower = materialize(lower, "lower", rows)
            jump = lower.groupBy("old").agg(F.min("label").alias("hop"))
        # A label names itself at some id, so every label has a hop.
        step = join_facts(lower, jump.select(F.col("old").alias("label"), "hop"), "label", n).select("id", F.col("old"), F.least("label", "hop").alias("label"))
        new = materialize(step, "labels", rows)
        changed = new.where("label <> old").count()
        labels = new.select("id", "label")
        if not changed:
            return labels
    raise RuntimeError(f"labels still change after {max_rounds} rounds")
