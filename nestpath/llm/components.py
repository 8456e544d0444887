"""Connected components of links that no single machine could hold."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nestpath.plans.scratch import materialize


def extend(labels: DataFrame, links: DataFrame) -> DataFrame:
    """labels (doc, comp) after uniting the ends of links (a, b); comp is the smallest document id of its component.

    Every round hooks each root to its smallest neighbouring root and then follows the hooks to their ends, so the
    number of rounds grows with the logarithm of the longest path. Each round is a written table.
    """
    while True:
        of = lambda end: labels.select(F.col("doc").alias(end), F.col("comp").alias(f"r{end}"))
        roots = links.join(of("a"), "a").join(of("b"), "b").where("ra <> rb")
        hooks = roots.groupBy(F.greatest("ra", "rb").alias("root")).agg(F.min(F.least("ra", "rb")).alias("up"))
        hooks = materialize(hooks, "hooks")
        if hooks.isEmpty():
            return labels
        while True:
            above = hooks.select(F.col("root").alias("up"), F.col("up").alias("top"))
            jumped = materialize(hooks.join(above, "up", "left").select("root", F.coalesce("top", "up").alias("up"), F.col("top").isNotNull().alias("moved")), "hooks")
            hooks = jumped.select("root", "up")
            if jumped.where("moved").isEmpty():
                break
        labels = materialize(labels.join(hooks.withColumnRenamed("root", "comp"), "comp", "left").select("doc", F.coalesce("up", "comp").alias("comp")), "labels")
