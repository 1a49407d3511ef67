"""Connected components by joins."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from octmat.sources.shared import written


def components(edges: DataFrame) -> DataFrame:
    """(id, root) of every id in ``edges`` (a, b): the smallest id that it is linked to over any number of links.

    Each round takes the smallest root among the neighbours, hooks whole trees and then halves paths, so rounds grow with the
    logarithm of a component's width. Each round is a written table; none of it comes to the driver.
    """
    edges = written(edges.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "edges")
    both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    roots = written(both.groupBy(F.col("a").alias("id")).agg(F.least(F.min("b"), F.first("a")).alias("root")), "roots")
    while True:
        near = both.join(roots.select(F.col("id").alias("b"), F.col("root").alias("r")), "b").groupBy(F.col("a").alias("id")).agg(F.min("r").alias("r"))
        seen = roots.join(near, "id").select("id", "root", F.least("root", "r").alias("new"))
        hooked = seen.groupBy("root").agg(F.min("new").alias("to"))  # a tree hooks on to the smallest root that any of its members has met
        step = seen.join(hooked, "root").select("id", "root", F.least("new", "to").alias("new"))
        up = step.select(F.col("id").alias("new"), F.col("new").alias("up"))
        step = written(step.join(up, "new", "left").select("id", "root", F.least("new", "up").alias("new")), "roots")
        roots = step.select("id", F.col("new").alias("root"))
        if step.where("new <> root").isEmpty():
            return roots
