"""Connected components by alternating star contractions, on DataFrames only."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from scanspark.cluster import cut, discard

#: Edges of which any number may stand at one node without harm to a task.
FEW_EDGES = 1 << 18


def _state(edges: DataFrame) -> tuple:
    row = edges.agg(F.count("*").alias("n"), F.bit_xor(F.xxhash64("u", "v")).alias("h")).first()
    return row["n"], row["h"]


class _Round:
    """One contraction of ``edges``, n of them, with the tables that it wrote on the way."""

    def __init__(self, n: int):
        self.n, self.made = n, []

    def with_least(self, rows: DataFrame) -> tuple[DataFrame, DataFrame]:
        """Rows (u, v) with the least v of their u as m, and those least alone.

        A hub's rows must not meet in one task: beyond few edges the least neighbours are a table of their own, so
        that the join is one of two plain exchanges, which the adaptive plan splits.
        """
        least = rows.groupBy("u").agg(F.min("v").alias("m"))
        if self.n <= FEW_EDGES:
            return rows.join(least, "u"), least
        self.made.append(cut(least))
        return rows.join(self.made[-1], "u"), self.made[-1]

    def large(self, edges: DataFrame) -> DataFrame:
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        joined = self.with_least(both)[0].where("v > u")
        return joined.select(F.col("v").alias("u"), F.least("m", "u").alias("v")).where("u <> v").distinct()

    def small(self, edges: DataFrame) -> DataFrame:
        down = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
        joined, least = self.with_least(down)
        moved = joined.where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        return moved.unionByName(least.select("u", F.col("m").alias("v"))).distinct()


def components(edges: DataFrame, limit: int = 60) -> DataFrame:
    """Nodes of ``edges`` (u, v: long, u <> v) with the least node of their component: (node, root).

    Nulls and self-loops are ignored, repeated edges count once; an empty edge table gives an empty result. Each
    round is a table in the shared folder that replaces the one before; a row count and a checksum reach the driver.
    """
    current = cut(edges.where("u <> v").select(F.col("u").cast("long"), F.col("v").cast("long")).distinct())
    before = _state(current)
    for _ in range(limit):
        if before[0] == 0:
            break
        step = _Round(before[0])
        after_step = cut(step.small(step.large(current)))
        discard(current, *step.made)
        current = after_step
        after = _state(current)
        if after == before:
            break
        before = after
    else:
        raise RuntimeError("components did not settle")
    star = current.select(F.col("u").alias("node"), F.col("v").alias("root"))
    return star.unionByName(star.select(F.col("root").alias("node"), "root")).distinct()
