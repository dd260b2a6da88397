"""Connected components of a table of links, without gathering any group: minimum labels with pointer jumping.

Each round every node takes the least label among its own, its neighbours' and its label's (one join and one partial
aggregation, so a hub is only a skewed join key, which Spark splits). Rounds are written to the shared folder, so lineage
stays short and a lost executor costs one round at most.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from crowdgrid.llm.common import written


def components(links: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """``node, label`` for every node of a link; the label is the least node of its component. ``links`` is read several times."""
    to = lambda x, y: links.select(F.col(x).alias("x"), F.col(y).alias("y"))
    both = to(a, b).unionByName(to(b, a))
    labels = written(both.groupBy(F.col("x").alias("node")).agg(F.least(F.min("y"), F.min("x")).alias("label")), "labels")
    while True:
        asked = both.unionByName(labels.select(F.col("node").alias("x"), F.col("label").alias("y")))
        heard = asked.join(labels.withColumnRenamed("node", "y"), "y").select(F.col("x").alias("node"), "label", F.lit(None).cast(labels.schema["label"].dataType).alias("old"))
        own = labels.select("node", "label", F.col("label").alias("old"))
        moved = written(heard.unionByName(own).groupBy("node").agg(F.min("label").alias("label"), F.max("old").alias("old")), "labels")
        labels = moved.select("node", "label")
        if moved.where("label <> old").isEmpty():
            return labels
