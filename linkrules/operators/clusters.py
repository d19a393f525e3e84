"""Connected components by repeated contraction towards the least neighbour.

Each round numbers the vertices at random (a hash of vertex and round), maps every vertex to the one of the least
number among itself and its neighbours, and replaces the edges by those between the images. A vertex stays only if it
is the least of its own neighbourhood or is chosen by a neighbour, and the numbers of one round tell nothing about
those of the next, so whatever the order of the ids each round leaves a constant share of the vertices on average:
the number of rounds is logarithmic for chains as for stars. The least vertex of each component is found at the end.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linkrules.plans.scratch import Scratch


def connected_components(
    spark: SparkSession, edges: DataFrame, u: str = "u", v: str = "v", scratch: Scratch | None = None
) -> DataFrame:
    """(node, component) for every vertex that has an edge to another; component is the least vertex reachable.

    Vertices may be of any ordered type. Null ends and loops count for nothing; repeated edges count once; no edge
    gives no row. Each round is written to the shared folder, and only a test for edges reaches the driver. There is
    no limit of rounds: at least one vertex of every component with an edge goes in each, so the loop ends.
    """
    scratch = scratch or Scratch(spark, "components")
    left = scratch.keep(
        edges.select(F.least(u, v).alias("a"), F.greatest(u, v).alias("b"))
        .where(F.col(u).isNotNull() & F.col(v).isNotNull() & (F.col("a") != F.col("b")))
        .distinct()
        if (u, v) != ("a", "b")
        else edges.distinct(),
        "edges",
    )
    found, turn = None, 0
    while not left.isEmpty():
        turn += 1
        number = lambda x: F.struct(F.xxhash64(F.lit(turn), x).alias("r"), x.alias("x"))  # noqa: E731, B023
        both = left.select("a", "b").unionAll(left.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min(number(F.col("b"))).alias("m"))
        image = scratch.keep(least.select("a", F.least("m", number(F.col("a")))["x"].alias("p")), "image")
        before = [x for x in (found, left) if x is not None]
        if found is None:
            found = image.select(F.col("a").alias("node"), F.col("p").alias("component"))
        else:
            found = found.join(image, found["component"] == image["a"], "left").select("node", F.coalesce("p", "component").alias("component"))
        found = scratch.keep(found, "found")
        ends = image.select(F.col("a").alias("b"), F.col("p").alias("pb"))
        left = left.join(image, "a").join(ends, "b").where(F.col("p") != F.col("pb"))
        left = scratch.keep(left.select(F.least("p", "pb").alias("a"), F.greatest("p", "pb").alias("b")).distinct(), "edges")
        # the tables of a round are read by the next one only
        for done in [*before, image]:
            scratch.drop(done)
    if found is None:
        kind = left.schema["a"].dataType
        return left.select(F.col("a").cast(kind).alias("node"), F.col("b").cast(kind).alias("component"))
    heads = found.groupBy("component").agg(F.min("node").alias("head"))
    return found.join(heads, "component").select("node", F.col("head").alias("component"))
