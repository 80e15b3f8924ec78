"""Connected components of links between ids, without collecting anything."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import durable


def connected_components(links: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(id, component) for every id that occurs in a link; component is the smallest id reachable.

    Labels spread along links and jump over labels already found, so the number of rounds grows with the logarithm
    of a component's diameter. Each round is a table of its own; the minima combine before the shuffle, so a hub
    with many links is no hot spot.
    """
    both = links.select(F.col(a).alias("a"), F.col(b).alias("b")).where("a <> b")
    both = durable(both.unionByName(both.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "links")
    labels = durable(both.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("id"), F.least("a", "m").alias("component")), "labels")
    while True:
        near = both.join(labels.select(F.col("id").alias("b"), "component"), "b").groupBy(F.col("a").alias("id")).agg(F.min("component").alias("m"))
        spread = labels.join(near, "id").select("id", F.col("component").alias("old"), F.least("component", "m").alias("hop"))
        jump = labels.select(F.col("id").alias("hop"), F.col("component").alias("far"))
        step = spread.join(jump, "hop").select("id", F.least("hop", "far").alias("component"), (F.least("hop", "far") < F.col("old")).alias("moved"))
        step = durable(step, "labels")
        moved = step.where("moved").limit(1).count()
        labels = step.select("id", "component")
        if not moved:
            return labels
