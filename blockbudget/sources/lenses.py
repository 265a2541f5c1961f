"""Fields and blocks read from the given tables.

A block row: frame, block_id, dims (points along each axis), values (x fastest, then y, z).
A point row: frame, x, y, z, v. Generated fields use integers only, so that other engines
compute the same.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

STORM = (40, 40, 16)
SHIP = (16, 16, 12)
HOURS = (24, 24)
SIDE = 4
#: Known ranges of the variables, for histograms.
RANGES = {"storm": (-60.0, 80.0), "vec": (-1.0, 1.0), "ship": (0.0, 105000.0), "hour": (0.0, 600.0)}
#: Blocks as large as those of the saved run that the published figures are about, and how many a frame has along each axis.
BRICK, BRICKS = (55, 55, 38), (40, 40, 10)


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def vec_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    """L1: every vector is a 4x4x4 block of 32-bit floats, its label the frame."""
    cubes = read(spark, sf_dir, "embeddings").filter("label is not null and size(embedding) = 64")
    return cubes.select(F.col("label").alias("frame"), F.col("vec_id").alias("block_id"), F.lit([4, 4, 4]).alias("dims"), F.col("embedding").alias("values"))


def days(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events with their frame: the number of days since the first one (a single aggregate row is broadcast)."""
    events = read(spark, sf_dir, "events").select("event_id", "ts", "user_id", "value", F.to_date("ts").alias("date"))
    start = events.agg(F.min("date").alias("start"))
    return events.join(F.broadcast(start)).withColumn("frame", F.date_diff("date", "start")).drop("start", "date")


def storm_kernels(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two blobs a frame: one that drifts, with a radius from the day's mean, one from the day's largest event.

    One row a frame. Nothing is kept for other queries of a session: each reads the events itself, as they are by then.
    """
    minute = F.hour("ts") * 60 + F.minute("ts")
    top = F.max_by(F.struct("user_id", minute.alias("minute"), "value"), F.struct("value", -F.col("event_id")))
    cents = F.sum(F.round(F.col("value") * 100).cast("long"))
    day = days(spark, sf_dir).groupBy("frame").agg(cents.alias("cents"), F.count("value").alias("n"), top.alias("top"))
    whole = lambda text: F.expr(text).cast("long")
    kernels = day.select(
        "frame",
        F.struct(whole("8 + (4 * frame) div 5").alias("cx"), whole("12 + frame div 2").alias("cy"), whole("6").alias("cz"), whole("40 + cents div (100 * n)").alias("r2")).alias("main"),
        F.struct(whole("(7 * top.user_id) % 40").alias("cx"), whole("(40 * top.minute) div 1440").alias("cy"), whole("4").alias("cz"), whole("10 + floor(top.value / 10)").alias("r2")).alias("burst"),
    )
    return kernels


def storm_value(x: Column, y: Column, z: Column) -> Column:
    def of(k: str) -> Column:
        c = lambda f: F.col(f"{k}.{f}")
        d2 = (x - c("cx")) * (x - c("cx")) + (y - c("cy")) * (y - c("cy")) + F.lit(2) * (z - c("cz")) * (z - c("cz"))
        w = F.greatest(F.lit(-60).cast("long"), F.lit(80) - F.floor((F.lit(140) * d2) / c("r2")))
        return F.when(w > -60, F.least(F.lit(80).cast("long"), w + F.pmod(F.lit(7) * x + F.lit(13) * y + F.lit(5) * z, F.lit(5)))).otherwise(F.lit(-60).cast("long"))

    return F.greatest(of("main"), of("burst")).cast("float")


def storm_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """L4 as points: one row a grid point, without a shuffle (kernels are two a frame and broadcast)."""
    nx, ny, nz = STORM
    kernels = storm_kernels(spark, sf_dir)
    cells = spark.range(nx * ny * nz).select((F.col("id") % nx).alias("x"), (F.floor(F.col("id") / nx) % ny).alias("y"), F.floor(F.col("id") / (nx * ny)).alias("z"))
    return cells.join(F.broadcast(kernels)).select("frame", "x", "y", "z", storm_value(F.col("x"), F.col("y"), F.col("z")).alias("v"))


def _blob(x: np.ndarray, y: np.ndarray, z: np.ndarray, blob: dict[str, np.ndarray]) -> np.ndarray:
    c = {k: v[:, None] for k, v in blob.items()}
    d2 = (x - c["cx"]) ** 2 + (y - c["cy"]) ** 2 + 2 * (z - c["cz"]) ** 2
    w = np.maximum(-60, 80 - 140 * d2 // c["r2"])
    return np.where(w > -60, np.minimum(80, w + (7 * x + 13 * y + 5 * z) % 5), -60)


def storm(spark: SparkSession, sf_dir: str, kernels: DataFrame | None = None) -> DataFrame:
    """L4 as blocks of 4x4x4, made in place: no points, no shuffle of values.

    By arrays of many blocks at once in Arrow: the same as an array expression takes ten times as long, and an
    optimizer that merges projections would evaluate it once for each use of a value. ``kernels``: those of some frames.
    """
    nx, ny, nz = (n // SIDE for n in STORM)
    kernels = storm_kernels(spark, sf_dir) if kernels is None else kernels
    ids = spark.range(nx * ny * nz).select(F.col("id").alias("block_id"))
    i = np.arange(SIDE**3)
    inside = (i % SIDE, i // SIDE % SIDE, i // SIDE**2)
    fields = [f"{k}.{f}" for k in ("main", "burst") for f in ("cx", "cy", "cz", "r2")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            c = [col.to_numpy(zero_copy_only=False).astype(np.int64) for col in batch.columns]
            block = c[1]
            x, y, z = (SIDE * o[:, None] + at for o, at in zip((block % nx, block // nx % ny, block // (nx * ny)), inside))
            blobs = [dict(zip(("cx", "cy", "cz", "r2"), c[k : k + 4])) for k in (2, 6)]
            values = np.maximum(_blob(x, y, z, blobs[0]), _blob(x, y, z, blobs[1])).astype(np.float32).ravel()
            n = batch.num_rows
            lists = pa.ListArray.from_arrays(pa.array(np.arange(n + 1, dtype=np.int32) * SIDE**3), pa.array(values))
            dims = pa.ListArray.from_arrays(pa.array(np.arange(n + 1, dtype=np.int32) * 3), pa.array(np.full(3 * n, SIDE, np.int32)))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), dims, lists], ["frame", "block_id", "dims", "values"])

    narrow = ids.join(F.broadcast(kernels)).select(F.col("frame").cast("int"), "block_id", *[F.col(f).alias(f.replace(".", "_")) for f in fields])
    return narrow.mapInArrow(run, "frame int, block_id long, dims array<int>, values array<float>")


def ship_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """L2: mean price in a 16x16x12 grid a year, filled with 0; sums are of whole cents."""
    lines = read(spark, sf_dir, "lineitem")
    keyed = lines.select(
        (F.year("l_shipdate") - 1995).alias("frame"), (F.col("l_partkey") % 16).alias("x"), (F.col("l_orderkey") % 16).alias("y"), (F.month("l_shipdate") - 1).cast("long").alias("z"), F.round(F.col("l_extendedprice") * 100).cast("long").alias("cents")
    )
    sparse = keyed.groupBy("frame", "x", "y", "z").agg((F.sum("cents") / F.count("cents") / 100).cast("float").alias("v"))
    return densify(sparse, SHIP)


def user_hours(spark: SparkSession, sf_dir: str) -> DataFrame:
    """L3: largest value by user slot and hour, a frame a day; 2-D, filled with 0."""
    keyed = days(spark, sf_dir).select("frame", (F.col("user_id") % 24).alias("x"), F.hour("ts").cast("long").alias("y"), F.lit(0).cast("long").alias("z"), "value")
    return densify(keyed.groupBy("frame", "x", "y", "z").agg(F.max("value").cast("float").alias("v")), (*HOURS, 1))


def densify(points: DataFrame, shape: tuple[int, ...], fill: float = 0.0) -> DataFrame:
    """Every cell of every frame that occurs, with ``fill`` where ``points`` has none."""
    nx, ny, nz = shape
    grid = points.sparkSession.range(nx * ny * nz).select((F.col("id") % nx).alias("x"), (F.floor(F.col("id") / nx) % ny).alias("y"), F.floor(F.col("id") / (nx * ny)).alias("z"))
    frames = points.select("frame").distinct()
    return frames.join(F.broadcast(grid)).join(points, ["frame", "x", "y", "z"], "left").select("frame", "x", "y", "z", F.coalesce("v", F.lit(fill)).cast("float").alias("v"))


def doc_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """L5: texts as 1-D blocks of bytes, owned by their source; the load is the text's length."""
    docs = read(spark, sf_dir, "documents")
    return docs.select(F.lit(0).alias("frame"), F.col("doc_id").alias("block_id"), "source", F.col("n_chars").alias("load"), F.encode("text", "utf-8").alias("bytes"))


def text_any(spark: SparkSession, sf_dir: str) -> DataFrame:
    """L6: pages, conversations and benchmark items as 1-D blocks of bytes; ``kind`` tells which, block ids count within it."""
    pages = read(spark, sf_dir, "pages").select(F.lit("page").alias("kind"), F.col("page_id").alias("block_id"), F.col("html").alias("text"))
    items = read(spark, sf_dir, "benchmark").select(F.lit("item"), "item_id", "text")
    turns = read(spark, sf_dir, "conversations").select(F.lit("turn"), F.xxhash64("conv_id", "turn", "role"), "text")
    return pages.union(items).union(turns).select("kind", F.lit(0).alias("frame"), F.col("block_id").cast("long"), F.encode("text", "utf-8").alias("bytes"))


def storm_bricks(spark: SparkSession, sf_dir: str, bricks: tuple[int, int, int] = BRICKS, frames: tuple[int, ...] | None = None) -> DataFrame:
    """The storm on a fine grid, in blocks of 55x55x38 points: as many bytes a block as in the published runs.

    Made block by block in Arrow from the frame's two kernels: no shuffle, and one block in memory at a time.
    """
    kernels = storm_kernels(spark, sf_dir)
    if frames is not None:
        kernels = kernels.filter(F.col("frame").isin(*frames))
    nx, ny, nz = bricks
    sizes = [n * b for n, b in zip(bricks, BRICK)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                k = row["block_id"]
                origin = (k % nx * BRICK[0], k // nx % ny * BRICK[1], k // (nx * ny) * BRICK[2])
                at = [((o + np.arange(b)) * (s / n)).astype(np.float32) for o, b, s, n in zip(origin, BRICK, STORM, sizes)]
                w = np.full((BRICK[2], BRICK[1], BRICK[0]), -60, np.float32)
                for blob in (row["main"], row["burst"]):
                    d2 = (at[0] - blob["cx"])[None, None, :] ** 2 + (at[1] - blob["cy"])[None, :, None] ** 2 + 2 * (at[2] - blob["cz"])[:, None, None] ** 2
                    np.maximum(w, 80 - 140 * d2 / np.float32(blob["r2"]), out=w)
                ripple = np.sin(7 * at[0])[None, None, :] + np.sin(13 * at[1])[None, :, None] + np.sin(5 * at[2])[:, None, None]
                values = np.where(w > -60, np.minimum(w + ripple, 80), -60).astype(np.float32).ravel()
                yield pa.RecordBatch.from_arrays([pa.array([row["frame"]], pa.int32()), pa.array([k], pa.int64()), pa.array([list(BRICK)], pa.list_(pa.int32())), pa.ListArray.from_arrays(pa.array([0, len(values)], pa.int32()), pa.array(values))], ["frame", "block_id", "dims", "values"])

    ids = spark.range(nx * ny * nz).select(F.col("id").alias("block_id"))
    return ids.join(F.broadcast(kernels)).select(F.col("frame").cast("int"), "block_id", "main", "burst").mapInArrow(run, "frame int, block_id long, dims array<int>, values array<float>")


def machine(spark: SparkSession, sf_dir: str, ranks: int) -> DataFrame:
    """L7: rank, node (of 25) and rack, from the nation and region tables."""
    nation = read(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("node"), F.col("n_regionkey").alias("rack"))
    return spark.range(ranks).select(F.col("id").cast("int").alias("rank"), (F.col("id") % 25).cast("int").alias("node")).join(F.broadcast(nation), "node")
