"""From metres and Pascals per second to cells per slice on a latitude-longitude grid with pressure layers.

dx/ds = u / (R cos phi), dy/ds = v / R, dz/ds = w / dp, with cos phi read from a table per row and interpolated linearly, so
that no trigonometric function runs inside a step."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np


@dataclass(frozen=True)
class Metric:
    coslat: tuple[float, ...]
    radius: float = 1.0

    @classmethod
    def of_rows(cls, ny: int, radius: float = 1.0) -> "Metric":
        """Rows spread from pole to pole, poles themselves left out; cosines to nine decimals."""
        lat = (np.arange(ny) + 0.5) / ny * np.pi - np.pi / 2
        return cls(tuple(np.round(np.cos(lat), 9).tolist()), radius)

    def to_index(self, u, v, w, dp, y):
        table, n = np.array(self.coslat), len(self.coslat)
        y = np.minimum(np.maximum(y, 0.0), float(n - 1))
        j = np.floor(y).astype(np.int64)
        p = table[j]
        cos = p + (table[np.minimum(j + 1, n - 1)] - p) * (y - np.floor(y))
        return u / (self.radius * cos), v / self.radius, w / dp
