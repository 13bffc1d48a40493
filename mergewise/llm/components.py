"""Connected components of a link table by contraction: each node hooks to its least neighbour, pointers are doubled, links are relabelled.

Nothing is collected; each round writes slim tables to the shared folder, and every round at least halves the nodes that still have links.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mergewise.llm.common import stage


def components(links: DataFrame) -> DataFrame:
    """links(a, b) -> (id, comp): every id in a link and the least id of its component. Self-links and repeats are allowed; null ends are ignored."""
    both = links.where("a is not null and b is not null")
    edges = stage(both.select(F.least("a", "b").alias("lo"), F.greatest("a", "b").alias("hi")).where("lo < hi").distinct(), "edges")
    labels = both.select(F.explode(F.array("a", "b")).alias("id")).distinct().select("id", F.col("id").alias("comp"))
    first = True
    while not edges.isEmpty():
        near = edges.select(F.col("hi").alias("n"), F.col("lo").alias("m")).unionByName(edges.select(F.col("lo").alias("n"), F.col("lo").alias("m")))
        up = stage(near.groupBy("n").agg(F.min("m").alias("p")), "hooks")
        for _ in range(2):
            up = stage(up.alias("x").join(up.select(F.col("n").alias("n2"), F.col("p").alias("p2")), F.col("p") == F.col("n2")).select("n", F.col("p2").alias("p")), "hooks")
        if first:
            labels, first = up.select(F.col("n").alias("id"), F.col("p").alias("comp")), False
        else:
            labels = stage(labels.join(up, F.col("comp") == F.col("n"), "left").select("id", F.coalesce("p", "comp").alias("comp")), "labels")
        lo = edges.join(up, F.col("lo") == F.col("n")).select(F.col("p").alias("lo"), "hi")
        hi = lo.join(up, F.col("hi") == F.col("n")).select("lo", F.col("p").alias("hi"))
        edges = stage(hi.where("lo <> hi").select(F.least("lo", "hi").alias("lo"), F.greatest("lo", "hi").alias("hi")).distinct(), "edges")
    return labels
