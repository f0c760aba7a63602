"""Declared machines: speeds are parameters of the models, never measurements."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession


@dataclass(frozen=True)
class Tier:
    """Bytes per second, microseconds per open, whether nodes share it."""

    name: str
    bandwidth: int
    open_us: int
    shared: bool


#: The WAN has the published 1 Gb/s; the other speeds are ours.
TIERS = (
    Tier("nfs", 500_000_000, 2_000, True),
    Tier("pfs", 2_000_000_000, 1_000, True),
    Tier("ssd", 1_500_000_000, 100, False),
    Tier("ram", 6_000_000_000, 10, False),
    Tier("wan", 125_000_000, 50_000, True),
)


@dataclass(frozen=True)
class Level:
    """A cache level: bytes, what shares one (task, node or cluster), bytes per second, microseconds per hit."""

    name: str
    capacity: int
    scope: str
    bandwidth: int
    latency_us: int


# Capacities and scopes of the four cache levels. Speeds are ours.
LEVELS = (
    Level("L1", 64 << 20, "task", 10_000_000_000, 1),
    Level("L2", 16 << 30, "node", 8_000_000_000, 2),
    Level("L3", 200 << 30, "node", 1_500_000_000, 100),
    Level("L4", 512 << 30, "cluster", 1_000_000_000, 1_000),
)


def tiers(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([(t.name, t.bandwidth, t.open_us, t.shared) for t in TIERS], "tier string, bandwidth bigint, open_us bigint, shared boolean")
