"""The iterative learning pipeline: four stages in a row, or aggregation folded into its readers and training beside the loop."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from flowlens.machines import TIERS

BW = {t.name: t.bandwidth for t in TIERS}
# Five configurations, and the size of the experiment.
CONFIGS = (("original", "nfs"), ("original", "pfs"), ("shortened", "nfs"), ("shortened", "pfs"), ("shortened", "pfs+ram"))
ITERS, SIMS, NODES = 5, 12, 2


def stage_times(e: DataFrame, tier: str, scale: int, compute: dict[str, int]) -> dict[str, int]:
    """Microseconds of each kind of task: bytes over the tier's bandwidth, and its compute. Under `pfs+ram` what tasks write stays in RAM."""
    fast, slow = (BW["ram"], BW["pfs"]) if tier == "pfs+ram" else (BW[tier], BW[tier])
    task = F.when(F.col("role") == "consumer", F.col("dst")).otherwise(F.col("src"))
    rows = e.groupBy(F.regexp_extract(task, "^T:([a-z]+)", 1).alias("kind"), "role").agg(F.sum("volume").alias("v")).collect()  # kinds of tasks, not tasks
    out = dict(compute)
    for r in rows:
        bw = fast if tier == "pfs+ram" and r["role"] == "producer" else slow
        out[r["kind"]] = out.get(r["kind"], 0) + int(r["v"]) * scale * 1_000_000 // bw
    return out


COMPUTE = {"sim": 60_000_000, "aggregate": 2_000_000, "train": 30_000_000, "infer": 8_000_000}


def original(t: dict[str, int], iters: int = ITERS) -> list[tuple[int, int, int]]:
    """(iteration, end, age of the model used in iterations): all four stages in a row."""
    one = t["sim"] + t["aggregate"] + t["train"] + t["infer"]
    return [(k, (k + 1) * one, 0) for k in range(iters)]


def shortened(t: dict[str, int], iters: int = ITERS, async_train: bool = True, used: float = 0.5) -> list[tuple[int, int, int]]:
    """The inner loop is simulation and inference, which aggregates only the part it uses; training restarts on the newest outputs when it ends."""
    fold = int(t["aggregate"] * used)
    inner, train = t["sim"] + t["infer"] + fold, t["train"] + fold
    if not async_train:
        return [(k, (k + 1) * (inner + train), 0) for k in range(iters)]
    out, ready, busy_until, model = [], [], 0, -1
    for k in range(iters):
        end = (k + 1) * inner
        while ready and ready[0][0] <= end:
            model = ready.pop(0)[1]
        if end >= busy_until:
            busy_until = end + train
            ready.append((busy_until, k))
        out.append((k, end, k - model))
    return out


def run(spark: SparkSession, e: DataFrame, configs=CONFIGS, iters: int = ITERS, scale: int = 20_000, compute: dict[str, int] | None = None) -> DataFrame:
    """(variant, tier, iteration, end_us, staleness) of every configuration."""
    rows = []
    for variant, tier in configs:
        t = stage_times(e, tier, scale, compute or COMPUTE)
        rows += [(variant, tier, *r) for r in (original(t, iters) if variant == "original" else shortened(t, iters))]
    return spark.createDataFrame(rows, "variant string, tier string, iteration int, end_us bigint, staleness int")
