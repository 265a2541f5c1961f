"""The loop itself, on measured time: score, order, reduce, place, render, time, and the next percentage.

A frame costs two jobs. The first scores and orders narrow rows and brings back the cut: one score and id. The second
scans the payload again, reduces by the cut, moves it once to its ranks, and renders; each rank's time is taken
inside its task, so the slowest rank is known however many of them share the machine.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.scores import score, with_score
from ..operators.placement import hash_rank, place
from ..operators.ranking import cut_rank, rank_blocks
from ..operators.reduction import reduce_to_corners
from ..operators.rendering import render_ranks
from ..sources import lenses
from .control import Controller, FixedPercent, StepClock, drain
from .experiments import storm_owner

CONTROL = "frame int, p double, t double, target double, branch string, p_next double, slowest double, pipeline double, tris long, kept long"
#: Verdicts and ranks of a frame's blocks, some 20 bytes each; a frame has thousands.
MOST_BLOCKS = 2_000_000


@dataclass
class Setup:
    """What one run of the loop fixes: the metric, the placement (none, random, deal, queue), the level, the ranks."""

    owner: Callable
    metric: str = "variance"
    known: tuple[float, float] | None = None
    placement: str = "deal"
    ranks: int = 25
    level: float = 45.0
    measure: str = "render"
    clock: StepClock = field(default_factory=StepClock)


def _under(cut: tuple[float, int] | None) -> Column:
    """Whether a scored block is at or before the cut."""
    if cut is None:
        return F.lit(False)
    score_, id_ = F.lit(float(cut[0])), F.lit(int(cut[1]))
    return (F.col("score") < score_) | ((F.col("score") == score_) & (F.col("block_id") <= id_))


def _sent(blocks: DataFrame, ranked: DataFrame, cut: tuple[float, int] | None, count: int, setup: Setup) -> DataFrame:
    """The reduced payload with its rank. Placements without an order decide on the spot; the others take a narrow plan along."""
    if setup.placement in ("none", "queue"):
        dst = setup.owner(F.col("block_id")) if setup.placement == "none" else hash_rank(setup.ranks)
        scored = with_score(blocks, setup.metric, setup.known) if cut is not None else blocks.withColumn("score", F.lit(0.0))
        return reduce_to_corners(scored.withColumn("reduced", _under(cut))).withColumn("dst", dst.cast("int"))
    plan = place(ranked, setup.placement, setup.ranks).select("frame", "block_id", "score", "dst")
    joined = blocks.join(F.broadcast(plan) if count <= MOST_BLOCKS else plan, ["frame", "block_id"])
    return reduce_to_corners(joined.withColumn("reduced", _under(cut)))


def run_frame(blocks: DataFrame, frame: int, p: float, setup: Setup) -> dict:
    """Steps 1 to 5 on the blocks of one frame; the clock has the time of each."""
    clock = setup.clock
    with clock.time(frame, "score_order"):
        ranked = rank_blocks(score(blocks, (setup.metric,), setup.known).drop("metric")).persist()
        # the first row, for n, and the last one that is reduced
        ends = ranked.filter((F.col("pos") == 1) | (F.col("pos") == cut_rank(p, F.col("n")))).orderBy("pos").collect()
    count = ends[0]["n"] if ends else 0
    reduced = int(p * count / 100)
    cut = (ends[-1]["score"], ends[-1]["block_id"]) if reduced else None
    with clock.time(frame, "reduce_move_render"):
        sent = _sent(blocks, ranked, cut, count, setup)
        ranks = render_ranks(sent.repartitionById(setup.ranks, F.col("dst")), setup.level).collect()  # one row a rank
    ranked.unpersist()
    slowest = max((r["seconds"] for r in ranks), default=0.0)
    clock.add(frame, "render", slowest)
    return {"slowest": slowest, "pipeline": clock.seconds(frame, "pipeline"), "tris": sum(r["tris"] for r in ranks), "kept": count - reduced, "blocks": sum(r["blocks"] for r in ranks)}


def run(frames: Iterable[tuple[int, DataFrame]], control: Controller | FixedPercent, setup: Setup) -> list[dict]:
    """CONTROL rows of (frame, blocks) pairs in order; each percentage waits for the time of the frame before."""
    out = []
    for frame, blocks in frames:
        p = float(control.now)
        got = run_frame(blocks, frame, p, setup)
        t = got["slowest"] if setup.measure == "render" else got["pipeline"]
        after = control.observe(t)
        out.append({"frame": frame, "p": p, "t": t, "target": getattr(control, "target", None), "branch": control.branch, "p_next": float(after)} | {k: got[k] for k in ("slowest", "pipeline", "tris", "kept")})
    return out


def storm_frames(spark: SparkSession, sf_dir: str, most: int | None = None) -> list[tuple[int, DataFrame]]:
    """Frames of the storm in order, or ``most`` equally spaced ones; the events are read once for all frames, and not within their times."""
    found = lenses.storm_kernels(spark, sf_dir)
    every = sorted(found.collect(), key=lambda r: r["frame"])  # nine numbers a frame
    if most is not None and len(every) > most:
        every = [every[i * len(every) // most] for i in range(most)]
    return [(r["frame"], lenses.storm(spark, sf_dir, spark.createDataFrame([r], found.schema))) for r in every]


def storm_setup(ranks: int = 4, **changes) -> Setup:
    """Few ranks: their times are taken on one machine here, and hold more work each."""
    return Setup(lambda _: storm_owner(ranks), known=lenses.RANGES["storm"], ranks=ranks, **changes)


def adapted(spark: SparkSession, sf_dir: str, share: float = 0.5, **changes) -> DataFrame:
    """The loop over all frames; the target is a share of what the first frame takes with nothing reduced."""
    frames = storm_frames(spark, sf_dir)
    setup = storm_setup(**changes)
    run_frame(frames[0][1], -2, 0.0, setup)  # start-up is not timed
    got = run_frame(frames[0][1], -1, 0.0, setup)
    target = share * (got["slowest"] if setup.measure == "render" else got["pipeline"])
    rows = run(frames, Controller(target), setup)
    return spark.createDataFrame([tuple(r[f.split()[0]] for f in CONTROL.split(", ")) for r in rows], CONTROL)


def step_times(spark: SparkSession, sf_dir: str, percents: tuple[float, ...] = (0.0, 90.0), frames: int = 3) -> DataFrame:
    """p, place, frame, step, seconds: what each step of a frame takes, with and without placement."""
    rows = []
    chosen = storm_frames(spark, sf_dir, frames)
    for place in ("none", "deal"):
        for p in percents:
            setup = storm_setup(placement=place)
            run(chosen, FixedPercent(p), setup)
            rows += [(p, place, f, step, s) for f, step, s in setup.clock.steps]
    return spark.createDataFrame(rows, "p double, place string, frame int, step string, seconds double")


def score_overhead(spark: SparkSession, sf_dir: str, metrics: tuple[str, ...], frames: int = 3) -> DataFrame:
    """metric, score_s, render_s, share: wall time of scoring some frames, against that of rendering them whole."""
    setup = storm_setup(placement="none")
    chosen = storm_frames(spark, sf_dir, frames)
    run(chosen, FixedPercent(0.0), setup)
    render = sum(s for _, step, s in setup.clock.steps if step == "reduce_move_render")
    rows = []
    for metric in metrics:
        clock = StepClock()
        for f, blocks in chosen:
            with clock.time(f, "score"):
                drain(score(blocks, (metric,), setup.known))
        total = sum(s for _, _, s in clock.steps)
        rows.append((metric, total, render, total / render))
    return spark.createDataFrame(rows, "metric string, score_s double, render_s double, share double")
