"""Connected components of a link table by label passing with pointer jumping."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from walkcluster.llm._base import drop_written, written


def component_labels(links: DataFrame) -> DataFrame:
    """links: a long, b long (each once, any direction). Gives v, label (the smallest id reachable).

    Only vertices with a link are listed. A round passes the smallest label over links and then
    along labels, so chains shorten by half; every round is a written table.
    """
    both = written(links.select("a", "b").union(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).where("a <> b").distinct(), "arcs")
    labels = written(both.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("v"), F.least("a", "m").alias("label")), "labels")
    while True:
        passed = both.join(labels.select(F.col("v").alias("b"), "label"), "b").groupBy("a").agg(F.min("label").alias("near"))
        near = labels.join(passed.withColumnRenamed("a", "v"), "v").select("v", "label", F.least("label", "near").alias("next"))
        jump = labels.select(F.col("v").alias("next"), F.col("label").alias("far"))
        new = written(near.join(jump, "next", "left").select("v", F.least("next", F.coalesce("far", "next")).alias("label"), F.col("label").alias("old")), "labels")
        changed = new.where("label <> old").limit(1).count()
        drop_written(labels)
        labels = new.select("v", "label")
        labels._wc_path = new._wc_path
        if not changed:
            drop_written(both)
            return labels
