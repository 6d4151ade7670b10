"""Parameters of an index, and the folder that derived data goes to."""

from __future__ import annotations

import hashlib
import json
import tempfile
from dataclasses import asdict, dataclass
from functools import lru_cache

from pyspark.sql import SparkSession

RESOLUTIONS = ("day", "week", "month", "year")
LOADERS = ("grid", "str", "quad", "kd", "none")


@dataclass(frozen=True)
class IndexConfig:
    """What an administrator may tune; stored beside the manifest.

    block_rows, where given, replaces block_bytes as the size of a partition (for small data and tests).
    """

    block_bytes: int = 128 << 20
    block_rows: int | None = None
    sample_ratio: float = 0.01
    sample_cap: int = 100 << 20
    per_slice_min: int = 0
    resolutions: tuple = RESOLUTIONS
    slicing: str = "time"
    fanouts: tuple = (1, 7, 30, 365)
    spatial: str = "str"
    max_depth: int = 12
    tau: float = 0.8
    alpha: float = 1.0
    beta: float = 0.001
    seed: int = 42
    value: str | None = None

    def __post_init__(self):
        if self.spatial not in LOADERS:
            raise ValueError(f"unknown loader {self.spatial!r}")
        if self.slicing not in ("time", "data", "all"):
            raise ValueError(f"unknown slicing {self.slicing!r}")
        for r in self.resolutions if self.slicing == "time" else ():
            if r not in RESOLUTIONS:
                raise ValueError(f"unknown resolution {r!r}")

    @property
    def layers(self) -> tuple[str, ...]:
        """Names of the layers, finest first."""
        if self.slicing == "all":
            return ("all",)
        if self.slicing == "data":
            return tuple(f"x{f}" for f in self.fanouts)
        return tuple(sorted(self.resolutions, key=RESOLUTIONS.index))

    def dumps(self) -> str:
        return json.dumps(asdict(self), sort_keys=True)

    @staticmethod
    def loads(text: str) -> "IndexConfig":
        raw = json.loads(text)
        return IndexConfig(**{k: tuple(v) if isinstance(v, list) else v for k, v in raw.items()})

    def key(self) -> str:
        return hashlib.sha256(self.dumps().encode()).hexdigest()[:16]


@lru_cache(maxsize=1)
def _own_folder() -> str:
    return tempfile.mkdtemp(prefix="stlayers-")


def derived_folder(spark: SparkSession) -> str:
    """Where indexes that a query derives go: the cluster's shared folder. Only where driver and executors are one process may
    none be named; then it is a folder of our own."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named and spark.sparkContext.master.split("[")[0] != "local":
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return (named or _own_folder()).rstrip("/")
