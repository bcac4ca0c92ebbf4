"""Which kernel multiplies a slice pair: a table over bucket pairs, and the cut-off array it implies for the sparse route.

SS runs on the sparse route; SD, DS and DD in the dense route.  A pair (a, b) is sparse iff b < cutoff(a); so that look-up
and cut-off can never disagree, the SS region is made a staircase.
"""

from __future__ import annotations

import json
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

KERNELS = ("SS", "SD", "DS", "DD")


@dataclass(frozen=True)
class KernelTable:
    """kernel[a, b] is an index into KERNELS."""

    kernel: np.ndarray
    min_dense: float = 0.0

    @property
    def buckets(self) -> int:
        return len(self.kernel)

    @staticmethod
    def closed_form(buckets: int = 100) -> KernelTable:
        """The borders seen in measurements, in whole numbers: sparse up to a twentieth, dense from a half."""
        a = np.arange(1, buckets + 1)
        x, y = np.meshgrid(a, a, indexing="ij")
        out = np.where(x <= y, 1, 2)
        out[2 * np.minimum(x, y) >= buckets] = 3
        out[20 * np.maximum(x, y) <= buckets] = 0
        return KernelTable(out)

    @staticmethod
    def measured(seconds: np.ndarray, min_dense: float = 0.0) -> KernelTable:
        """seconds[kernel, a, b]: the fastest wins, then the SS region is closed to a staircase."""
        return KernelTable(np.argmin(seconds, 0), min_dense).repair(seconds)

    def repair(self, seconds: np.ndarray | None = None) -> KernelTable:
        """SS holds at (a, b) only if it holds at every smaller pair; elsewhere the best other kernel takes over."""
        ss = self.kernel == 0
        down = np.logical_and.accumulate(np.logical_and.accumulate(ss, 0), 1)
        other = 1 + np.argmin(seconds[1:], 0) if seconds is not None else KernelTable.closed_form(self.buckets).kernel.clip(1)
        return KernelTable(np.where(ss & ~down, other, self.kernel), self.min_dense)

    def pick(self, a: int, b: int) -> str:
        return KERNELS[self.kernel[a, b]]

    def cutoff(self, a: int) -> int:
        """First bucket that is not multiplied sparsely with bucket a."""
        row = self.kernel[a] == 0
        return int(len(row) if row.all() else np.argmin(row))

    def without(self, kernels: str) -> KernelTable:
        """Every pair on a dense kernel (kernels='SS'), or every pair sparse (kernels='dense')."""
        if kernels == "dense":
            return KernelTable(np.zeros_like(self.kernel), self.min_dense)
        other = KernelTable.closed_form(self.buckets).kernel
        a = np.arange(self.buckets)
        sides = np.where(a[:, None] <= a[None, :], 1, 2)
        return KernelTable(np.where(self.kernel == 0, np.where(other == 0, sides, other), self.kernel), self.min_dense)

    def binary(self) -> KernelTable:
        """Ablation: labels instead of pairs; a slice is sparse or dense by itself."""
        dense = 2 * np.arange(1, self.buckets + 1) >= self.buckets
        return KernelTable(np.where(dense[:, None], np.where(dense[None, :], 3, 2), np.where(dense[None, :], 1, 0)), self.min_dense)

    def kernel_column(self, a: Column, b: Column) -> Column:
        flat = F.split(F.lit(",".join(KERNELS[k] for k in self.kernel.ravel())), ",")
        return F.get(flat, a * self.buckets + b)

    def cutoff_column(self, a: Column) -> Column:
        cuts = F.split(F.lit(",".join(str(self.cutoff(i)) for i in range(self.buckets))), ",").cast("array<int>")
        return F.get(cuts, a)

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(i, j, self.pick(i, j)) for i in range(self.buckets) for j in range(self.buckets)], "a int, b int, kernel string")

    def save(self, path: str, note: str = "") -> None:
        with open(path, "w") as f:
            json.dump({"kernel": self.kernel.tolist(), "min_dense": self.min_dense, "note": note}, f)

    @staticmethod
    def load(path: str) -> KernelTable:
        with open(path) as f:
            x = json.load(f)
        return KernelTable(np.array(x["kernel"]), x["min_dense"])
