"""Merged summaries of a stated budget as arrays in memory: answers need no shuffle, and join sizes no job."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame


@dataclass
class PackedGrid:
    """Edges of both axes and the summed-area table between them."""

    xe: np.ndarray
    ye: np.ndarray
    sat: np.ndarray

    @classmethod
    def of(cls, grid: DataFrame, xlay: DataFrame, ylay: DataFrame) -> PackedGrid:
        """From a merged grid (ix, iy, v) and its layouts: budget rows come to the driver."""
        edges = []
        for lay in (xlay, ylay):
            rows = lay.select("lo", "hi").orderBy("lo").toPandas()
            edges.append(np.r_[rows["lo"].to_numpy(), rows["hi"].to_numpy()[-1:]])
        return cls.of_edges(grid, *edges)

    @classmethod
    def of_edges(cls, grid: DataFrame, xe: np.ndarray, ye: np.ndarray) -> PackedGrid:
        edges = [np.asarray(xe, float), np.asarray(ye, float)]
        cells = grid.select("ix", "iy", "v").toPandas()
        v = np.zeros((len(edges[0]) - 1, len(edges[1]) - 1))
        np.add.at(v, (cells["ix"].to_numpy(int), cells["iy"].to_numpy(int)), cells["v"].to_numpy(float))
        return cls(*edges, np.pad(v.cumsum(axis=0).cumsum(axis=1), ((1, 0), (1, 0))))

    def _below(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        """Mass below and left of points, linear inside cells."""
        i, j = (np.clip(np.searchsorted(e, p, "right") - 1, 0, len(e) - 2) for e, p in ((self.xe, x), (self.ye, y)))
        fx, fy = (np.clip((p - e[k]) / (e[k + 1] - e[k]), 0, 1) for e, p, k in ((self.xe, x, i), (self.ye, y, j)))
        s = self.sat
        return (s[i, j] * (1 - fx) + s[i + 1, j] * fx) * (1 - fy) + (s[i, j + 1] * (1 - fx) + s[i + 1, j + 1] * fx) * fy

    def counts(self, xlo: np.ndarray, xhi: np.ndarray, ylo: np.ndarray, yhi: np.ndarray) -> np.ndarray:
        return self._below(xhi, yhi) - self._below(xlo, yhi) - self._below(xhi, ylo) + self._below(xlo, ylo)

    def answer(self, queries: DataFrame) -> DataFrame:
        """q_id, est: one narrow stage. What goes to the workers is bounded by the budget."""
        xe, ye, sat = self.xe, self.ye, self.sat

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            grid = PackedGrid(xe, ye, sat)
            for b in batches:
                q = [b.column(k).to_numpy() for k in range(1, 5)]
                yield pa.RecordBatch.from_arrays([b.column(0), pa.array(grid.counts(*q))], names=["q_id", "est"])

        return queries.select("q_id", "xlo", "xhi", "ylo", "yhi").mapInArrow(run, "q_id long, est double")


@dataclass
class PackedGeom:
    """Columns of all regions of a combined geometric histogram: their bounds, regions, and four statistics by row."""

    lo: np.ndarray
    hi: np.ndarray
    region: np.ndarray
    stats: np.ndarray

    @classmethod
    def of(cls, combined: DataFrame, rows: int) -> PackedGeom:
        """From combine_geom: budget rows come to the driver."""
        t = combined.toPandas()
        cols = t[["region", "ix", "xlo", "xhi"]].drop_duplicates().sort_values(["xlo", "region"]).reset_index(drop=True)
        at = t.merge(cols.assign(k=np.arange(len(cols))), on=["region", "ix", "xlo", "xhi"])
        stats = np.zeros((4, len(cols), rows))
        for j, s in enumerate("cohv"):
            stats[j, at["k"].to_numpy(), at["iy"].to_numpy(int)] = at[s].to_numpy()
        return cls(cols["xlo"].to_numpy(), cols["xhi"].to_numpy(), cols["region"].to_numpy(int), stats)

    def join_sizes(self, other: PackedGeom) -> np.ndarray:
        """Estimated overlaps for every pair of regions, over the pieces of both sides' columns."""
        first = np.searchsorted(other.hi, self.lo, "right")
        last = np.searchsorted(other.lo, self.hi, "left")
        n = np.maximum(last - first, 0)
        i = np.repeat(np.arange(len(n)), n)
        j = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + first[i]
        piece = np.minimum(self.hi[i], other.hi[j]) - np.maximum(self.lo[i], other.lo[j])
        pa_, pb = piece / (self.hi - self.lo)[i], piece / (other.hi - other.lo)[j]
        dot = lambda s, t: np.einsum("ij,ij->i", self.stats[s][i], other.stats[t][j])
        each = (dot(0, 1) * pa_ + dot(1, 0) * pb + dot(2, 3) * pb + dot(3, 2) * pa_) / 4
        out = np.zeros((self.region.max(initial=-1) + 1, other.region.max(initial=-1) + 1))
        np.add.at(out, (self.region[i], other.region[j]), each)
        return out
