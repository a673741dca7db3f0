"""SQL table functions over TABLE(...) PARTITION BY region_id: vr_spg, vr_gabriel, vr_delaunay."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Row, SparkSession
from pyspark.sql.functions import udtf

from vagueregion.kernels import planar
from vagueregion.session import importable

_EDGE = "region_id bigint, a bigint, b bigint, w bigint"


class _Edges:
    """Gathers the samples of one partition and yields the edges of its graph when it ends."""

    def __init__(self) -> None:
        self.region, self.rows = None, []

    def eval(self, row: Row):  # noqa: ANN201
        self.region = row["region_id"]
        self.rows.append((row["sample_id"], row["x"], row["y"]))

    def edges(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        raise NotImplementedError

    def terminate(self):  # noqa: ANN201
        if not self.rows:
            return
        ids, x, y = (np.array(c, np.int64) for c in zip(*sorted(self.rows), strict=True))
        edges = self.edges(x, y)
        w = planar.squared(x, y, edges)
        for (p, q), v in zip(edges.tolist(), w.tolist(), strict=True):
            yield self.region, int(min(ids[p], ids[q])), int(max(ids[p], ids[q])), int(v)


class _Spg(_Edges):
    def edges(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        return planar.shortest_path_graph(x, y)


class _Gabriel(_Edges):
    def edges(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        return planar.gabriel(x, y)


class _Delaunay(_Edges):
    def edges(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        return planar.delaunay(x, y)[1]


def register_tables(spark: SparkSession) -> list[str]:
    """Register the table functions; call as SELECT * FROM vr_spg(TABLE(samples) PARTITION BY region_id)."""
    importable(spark)
    named = {"vr_spg": _Spg, "vr_gabriel": _Gabriel, "vr_delaunay": _Delaunay}
    for name, kind in named.items():
        spark.udtf.register(name, udtf(kind, returnType=_EDGE))
    return list(named)
