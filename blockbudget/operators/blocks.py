"""Decomposition of a domain into blocks, their owners, and the way back."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Grid:
    """Points along each axis and points of a block along each axis; 2-D grids have nz = 1."""

    shape: tuple[int, int, int]
    block: tuple[int, int, int]

    @property
    def blocks(self) -> tuple[int, int, int]:
        return tuple(n // b for n, b in zip(self.shape, self.block))

    @property
    def count(self) -> int:
        nx, ny, nz = self.blocks
        return nx * ny * nz

    def block_of(self, x: Column, y: Column, z: Column) -> Column:
        bx, by, bz = self.block
        nx, ny, _ = self.blocks
        return F.floor(x / bx) + F.lit(nx) * (F.floor(y / by) + F.lit(ny) * F.floor(z / bz))

    def index_in(self, x: Column, y: Column, z: Column) -> Column:
        bx, by, bz = self.block
        return (x % bx + F.lit(bx) * (y % by + F.lit(by) * (z % bz))).cast("int")

    def owner(self, block_id: Column, ranks: tuple[int, int]) -> Column:
        """Owner of a block on a px x py rank grid over x and y: regular, and blind to content."""
        px, py = ranks
        nx, ny, _ = self.blocks
        return (F.floor(block_id % nx * px / nx) + F.lit(px) * F.floor(F.floor(block_id / nx) % ny * py / ny)).cast("int")

    def origin(self, block_id: Column) -> tuple[Column, Column, Column]:
        nx, ny, _ = self.blocks
        bx, by, bz = self.block
        return block_id % nx * bx, F.floor(block_id / nx) % ny * by, F.floor(block_id / (nx * ny)) * bz


STORM_GRID = Grid((40, 40, 16), (4, 4, 4))
SHIP_GRID = Grid((16, 16, 12), (4, 4, 4))
HOURS_GRID = Grid((24, 24, 1), (4, 4, 1))


def keyed_points(points: DataFrame, grid: Grid) -> DataFrame:
    """frame, block_id, i, v: each point with its block and its place inside."""
    at = [F.col(c) for c in "xyz"]
    return points.select("frame", grid.block_of(*at).alias("block_id"), grid.index_in(*at).alias("i"), "v")


def to_blocks(points: DataFrame, grid: Grid) -> DataFrame:
    """Points gathered into one row a block: one shuffle on (frame, block_id), sorted inside the row."""
    gathered = keyed_points(points, grid).groupBy("frame", "block_id").agg(F.array_sort(F.collect_list(F.struct("i", "v"))).alias("cells"))
    return gathered.select("frame", "block_id", F.lit([b for b in grid.block if b > 1 or grid.shape[2] > 1] or [1]).alias("dims"), F.col("cells.v").alias("values"))


def to_points(blocks: DataFrame, grid: Grid) -> DataFrame:
    bx, by, _ = grid.block
    ox, oy, oz = grid.origin(F.col("block_id"))
    exploded = blocks.select("frame", "block_id", F.posexplode("values").alias("i", "v"))
    return exploded.select("frame", (ox + F.col("i") % bx).alias("x"), (oy + F.floor(F.col("i") / bx) % by).alias("y"), (oz + F.floor(F.col("i") / (bx * by))).alias("z"), "v")


def assign_owner(df: DataFrame, grid: Grid, ranks: tuple[int, int]) -> DataFrame:
    return df.withColumn("owner", grid.owner(F.col("block_id"), ranks))


def assign_owner_linear(df: DataFrame, ranks: int) -> DataFrame:
    """Owner by runs of block ids within a frame, for blocks without a grid."""
    by_id = Window.partitionBy("frame").orderBy("block_id")
    n = F.count("*").over(Window.partitionBy("frame"))
    return df.withColumn("owner", F.floor((F.row_number().over(by_id) - 1) * ranks / n).cast("int"))


def axes(spark, n: int, spacing: float = 1.0, stretch: float = 0.0) -> DataFrame:
    """Coordinates along a rectilinear axis; ``stretch`` widens the steps away from the middle."""
    i = F.col("id")
    return spark.range(n).select(i.cast("int").alias("i"), (i * spacing + stretch * (i - n // 2) * F.abs(i - n // 2)).cast("double").alias("coordinate"))


def sample_frames(df: DataFrame, k: int) -> DataFrame:
    """Rows of ``k`` frames equally spaced among those that occur."""
    frames = df.select("frame").distinct()
    placed = frames.withColumn("r", F.row_number().over(Window.orderBy("frame")) - 1).withColumn("n", F.count("*").over(Window.partitionBy()))
    picked = placed.withColumn("slot", F.floor(F.col("r") * k / F.col("n")))
    first = picked.groupBy("slot").agg(F.min("frame").alias("frame")).select("frame")
    return df.join(F.broadcast(first), "frame", "left_semi")


def with_halo(points: DataFrame, grid: Grid) -> DataFrame:
    """frame, block_id, i, v where blocks also hold the first layer of their upper neighbours.

    Each point is dealt to the up to eight blocks that it borders, before gathering; so no join.
    Blocks at the upper ends stay smaller; i runs over the enlarged block.
    """
    sizes, counts = grid.block, grid.blocks
    choices = []
    for axis, name in enumerate("xyz"):
        own = F.floor(F.col(name) / sizes[axis])
        below = F.when((F.col(name) % sizes[axis] == 0) & (F.col(name) > 0) & F.lit(counts[axis] > 1), F.array(own, own - 1)).otherwise(F.array(own))
        choices.append(below)
    out = points
    for name, choice in zip(("bx", "by", "bz"), choices):
        out = out.withColumn(name, F.explode(choice))
    ext = [s + 1 if c > 1 else s for s, c in zip(sizes, counts)]
    local = [F.col(n) - F.col(b) * s for n, b, s in zip("xyz", ("bx", "by", "bz"), sizes)]
    i = local[0] + F.lit(ext[0]) * (local[1] + F.lit(ext[1]) * local[2])
    nx, ny, _ = counts
    return out.select("frame", (F.col("bx") + F.lit(nx) * (F.col("by") + F.lit(ny) * F.col("bz"))).alias("block_id"), i.cast("int").alias("i"), "v")
