"""The outline of the shortest-path graph alone, by peeling; wants filtered input."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame

from vagueregion.kernels import planar, subdivision

from .proximity import per_region


def spg_outline(samples: DataFrame, assume_clean: bool = False) -> DataFrame:
    """Half-edges of the outer face (region_id, tail, head, x1, y1, x2, y2), the graph on the right.

    Only edges on the current outer face are tested; a failing one lies on no shortest path, so taking it away changes no
    distance and bares the next ones.  Samples on the hull stay on the outline whatever happens, so outliers must be out
    before: say so with ``assume_clean``.
    """
    if not assume_clean:
        raise ValueError("filter outliers first, then say assume_clean=True")

    def kernel(ids: np.ndarray, x: np.ndarray, y: np.ndarray) -> pd.DataFrame:
        edges = planar.gabriel(x, y)
        w = planar.squared(x, y, edges)
        near = planar.neighbours(len(ids), edges, w)
        sure: set[tuple[int, int]] = set()
        live = {tuple(e): int(v) for e, v in zip(edges.tolist(), w.tolist(), strict=True)}
        while True:
            own = np.array(sorted(live), np.int64).reshape(-1, 2)
            f = subdivision.trace(x, y, own)
            outer = np.flatnonzero(~f.bounded()[f.face]) if len(own) else np.zeros(0, np.int64)
            asked = {(min(a, b), max(a, b)) for a, b in zip(f.tail[outer].tolist(), f.head[outer].tolist(), strict=True)} - sure
            bad = [e for e in asked if planar.detour(near, *e, live[e], True) is not None]
            sure |= asked - set(bad)
            if not bad:
                return pd.DataFrame({"tail": ids[f.tail[outer]], "head": ids[f.head[outer]], "x1": x[f.tail[outer]], "y1": y[f.tail[outer]], "x2": x[f.head[outer]], "y2": y[f.head[outer]]})
            for a, b in bad:
                del live[a, b]
                near[a] = [(v, c) for v, c in near[a] if v != b]
                near[b] = [(v, c) for v, c in near[b] if v != a]

    return per_region(samples, kernel, "region_id bigint, tail bigint, head bigint, x1 bigint, y1 bigint, x2 bigint, y2 bigint")
