"""The aggregate block index: points clustered along a curve, boxes over them level by level.

Every level is a table of entries (id, parent, lo1..lod, hi1..hid, cnt, wsum, wmax); level 0 are the points themselves as
boxes without extent. Ids are dense along the curve, so a parent is its child's id without its low bits; a level number in
the top bits keeps ids of different levels apart.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.curve import curve_key, edges_of
from ..plans.storage import stored
from ..points import dense_numbers

LEAF_ROWS = 65536
FANOUT = 256
LEVEL_BITS = 56


@dataclass
class BlockIndex:
    d: int
    levels: list[DataFrame]
    leaf_rows: int
    fanout: int
    boxes: int = 1 << 62

    @property
    def top(self) -> int:
        return len(self.levels) - 1

    def catalog(self) -> DataFrame:
        """All boxes of the levels above the points, with their level."""
        out = None
        for level, entries in enumerate(self.levels[1:], 1):
            rows = entries.withColumn("level", F.lit(level))
            out = rows if out is None else out.union(rows)
        return out

    def nodes(self) -> int:
        return sum(level.count() for level in self.levels[1:])

    def save(self, path: str) -> None:
        for level, entries in enumerate(self.levels):
            entries.sortWithinPartitions("parent").write.mode("overwrite").parquet(f"{path}/level={level}")

    @staticmethod
    def load(spark: SparkSession, path: str, d: int, height: int, leaf_rows: int = LEAF_ROWS, fanout: int = FANOUT) -> BlockIndex:
        """The index as it was saved, with its number of boxes, on which the route of a search depends."""
        again = BlockIndex(d, [spark.read.parquet(f"{path}/level={k}") for k in range(height)], leaf_rows, fanout)
        again.boxes = again.nodes()
        return again


def build_index(points: DataFrame, d: int, leaf_rows: int = LEAF_ROWS, fanout: int = FANOUT, curve: str = "hilbert", bits: int = 6) -> BlockIndex:
    """Cluster (pid, x1..xd, w) along a curve: one range shuffle, one stored table, catalog levels by small aggregations."""
    if fanout & fanout - 1 or fanout < 2:
        raise ValueError("the fanout is a power of two")
    shift = fanout.bit_length() - 1
    edges = edges_of(points, d, bits)
    names = [f"x{i + 1}" for i in range(d)]
    held: list[DataFrame] = []
    placed = dense_numbers(points.withColumn("_k", curve_key(names, edges, bits, curve)), ["_k", "pid"], "_n", held)
    base = lambda level: F.lit(level << LEVEL_BITS)
    leaves = stored(placed.select("pid", (F.floor(F.col("_n") / leaf_rows).cast("long") + base(1)).alias("parent"), *names, "w"), "leaves")
    for df in held:
        df.unpersist()
    levels = [leaves.select(F.col("pid").alias("id"), "parent", *(F.col(x).alias(f"{s}{i + 1}") for s in ("lo", "hi") for i, x in enumerate(names)), F.lit(1).cast("long").alias("cnt"), F.col("w").alias("wsum"), F.col("w").alias("wmax"))]
    sums = [*(F.min(f"lo{i + 1}").alias(f"lo{i + 1}") for i in range(d)), *(F.max(f"hi{i + 1}").alias(f"hi{i + 1}") for i in range(d)), F.sum("cnt").alias("cnt"), F.sum("wsum").alias("wsum"), F.max("wmax").alias("wmax")]
    boxes = 0
    while True:
        level = len(levels)
        up = levels[-1].groupBy(F.col("parent").alias("id")).agg(*sums)
        up = up.withColumn("parent", F.shiftright(F.col("id") - base(level), shift) + base(level + 1)).select(*levels[0].columns).persist()
        levels.append(up)
        rows = up.count()
        boxes += rows
        if rows <= fanout:
            return BlockIndex(d, levels, leaf_rows, fanout, boxes)
