"""What a run did and how long it took."""

from __future__ import annotations

import time
from contextlib import contextmanager
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

from gridknn.kernel import COUNTERS


@dataclass
class RunReport:
    method: str = ""
    rows_r: int = 0
    rows_s: int = 0
    seconds: dict[str, float] = field(default_factory=dict)
    counts: dict[str, int] = field(default_factory=lambda: dict.fromkeys(COUNTERS, 0))
    blocks_r: int = 0
    blocks_s: int = 0
    io_s: float = 0.0
    directory_bytes: int = 0
    pending: list = field(default_factory=list)  # accumulators of rows that are found as they are read

    def settle(self) -> None:
        """Take over the counts of rows read since the join returned."""
        for sums in self.pending:
            for c, n in zip(COUNTERS, sums.value, strict=False):
                self.counts[c] += n
            self.io_s += sums.value[-1] / 1e6
        self.pending.clear()

    @contextmanager
    def phase(self, name: str):
        start = time.perf_counter()
        try:
            yield
        finally:
            self.seconds[name] = self.seconds.get(name, 0.0) + time.perf_counter() - start

    @property
    def elapsed_s(self) -> float:
        """All phases but the building of an index, which the paged methods don't count."""
        return sum(v for k, v in self.seconds.items() if k != "index")

    @property
    def dist_selectivity(self) -> float:
        self.settle()
        return self.counts["n_dist"] / max(1, self.rows_r * self.rows_s)

    @property
    def block_selectivity(self) -> float:
        self.settle()
        return self.counts["n_pairs"] / max(1, self.blocks_r * self.blocks_s)

    def row(self, **labels) -> dict:
        self.settle()
        return labels | {
            "method": self.method, "elapsed_s": self.elapsed_s, "io_s": self.io_s, "dist_selectivity": self.dist_selectivity, "block_selectivity": self.block_selectivity,
            "replicated_rows": self.counts["n_rows_sent"], "directory_bytes": self.directory_bytes, **{k: self.counts[k] for k in COUNTERS if k not in ("n_pairs", "n_rows_sent")},
        }

    def to_df(self, spark: SparkSession, **labels) -> DataFrame:
        return spark.createDataFrame([self.row(**labels)])


def speedup(other: float, own: float) -> float:
    """How much longer the other took, in units of one's own time."""
    return (other - own) / own


def relative_change(start: float, end: float) -> float:
    return (end - start) / start
