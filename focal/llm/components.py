"""Connected components of a link table by minimum labels with pointer jumping.

Every round is a stored table in the shared folder, so a lost executor costs one round
at most; nothing but counts reaches the driver.  Rounds grow with the logarithm of the
longest chain; links of a hub are pre-aggregated before they are shuffled.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import cells as C

ROUNDS = 100


def components(links: DataFrame) -> DataFrame:
    """links (a long, b long) -> (node long, comp long): comp is the least node of the component; only linked nodes appear."""
    both = C.saved(links.select("a", "b").where("a <> b").union(links.select("b", "a").where("a <> b")).distinct())
    now = C.saved(both.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("m")).select("node", F.least("node", "m").alias("comp")))
    for _ in range(ROUNDS):
        near = both.join(now, F.col("b") == F.col("node")).groupBy("a").agg(F.min("comp").alias("m"))
        step = now.join(near, F.col("node") == F.col("a"), "left").select("node", F.least("comp", F.coalesce("m", "comp")).alias("comp"), F.col("comp").alias("old"))
        jump = now.select(F.col("node").alias("p"), F.col("comp").alias("pc"))
        new = C.saved(step.join(jump, F.col("comp") == F.col("p"), "left").select("node", F.least("comp", F.coalesce("pc", "comp")).alias("comp"), "old"))
        changed = new.where("comp <> old").limit(1).count()
        now = new.select("node", "comp")
        if not changed:
            return now
    raise RuntimeError("components did not settle")


def extend(groups: DataFrame, links: DataFrame) -> DataFrame:
    """groups (node, comp) with more links: only the components that the new links touch are labelled again."""
    known = lambda c: groups.select(F.col("node").alias(f"{c}_node"), F.col("comp").alias(f"{c}_comp"))
    lifted = C.saved(links.join(known("a"), F.col("a") == F.col("a_node"), "left").join(known("b"), F.col("b") == F.col("b_node"), "left").select("a", "b", F.coalesce("a_comp", "a").alias("x"), F.coalesce("b_comp", "b").alias("y")))
    tops = components(lifted.select(F.col("x").alias("a"), F.col("y").alias("b"))).select(F.col("node").alias("top"), F.col("comp").alias("new"))
    ends = lifted.select(F.col("a").alias("node"), F.col("x").alias("comp")).union(lifted.select(F.col("b").alias("node"), F.col("y").alias("comp")))
    every = groups.unionByName(ends).distinct()
    return C.saved(every.join(tops, F.col("comp") == F.col("top"), "left").select("node", F.coalesce("new", "comp").alias("comp")).distinct())
