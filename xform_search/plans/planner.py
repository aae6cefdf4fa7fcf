"""Vector tables, the choice of method, and one ``search`` for all of them."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from xform_search.functions.linalg import blocks
from xform_search.functions.vectors import squared_norm
from xform_search.operators.index import KernelAgnosticIndex, build_index, search_cascade_below, search_index
from xform_search.operators.scan import complete, rejected, sampled, search_exact, usable, vectors
from xform_search.operators.sketch import Sketch, default_rows, search_sketch
from xform_search.operators.store import open_index, write_index
from xform_search.plans.reduce import TransformQuery
from xform_search.sources.folders import work_folder

#: Dimensions up to which the index alone serves, and from which the sketch alone does; rows under which no index pays.
INDEX_BELOW, SKETCH_ABOVE, SMALL = 64, 200, 100_000


def choose_method(d: int, n: int, r: int, diagonal: bool = False, sketch_rows: int | None = None) -> str:
    """exact, index, cascade or sketch.

    A sketch with no fewer rows than the query saves nothing, nor does one of
    a diagonal matrix; a small table isn't worth an index.
    """
    useful = not diagonal and r > (sketch_rows or default_rows(d))
    if n < SMALL or d > SKETCH_ABOVE:
        return "sketch" if useful else "exact"
    if d < INDEX_BELOW or not useful:
        return "index"
    return "cascade"


@dataclass
class VectorTable:
    """A table of (id, vec, ...) with what one aggregate says of it."""

    data: DataFrame
    d: int
    n: int
    longest: float
    shortest: float
    indexes: dict[bool, KernelAgnosticIndex] = field(default_factory=dict)

    @staticmethod
    def of(data: DataFrame, id: str = "id", vec: str = "vec") -> VectorTable:
        rows = data.withColumnsRenamed({id: "id", vec: "vec"}) if (id, vec) != ("id", "vec") else data
        d = (rows.where(F.col("vec").isNotNull()).agg(F.mode(F.size("vec")).alias("d")).first()["d"]) or 0
        x = F.col("vec").cast("array<double>")
        s = complete(rows, d).agg(F.count("*").alias("n"), F.max(squared_norm(x)).alias("hi"), F.min(squared_norm(x)).alias("lo")).first()
        return VectorTable(rows, d, s["n"], float(np.sqrt(s["hi"] or 0)), float(np.sqrt(s["lo"] or 0)))

    def rejected(self) -> DataFrame:
        return rejected(self.data, self.d)

    def plan(self, queries: list[TransformQuery], method: str = "auto") -> str:
        if method != "auto":
            return method
        return choose_method(self.d, self.n, max(len(t.q) for t in queries), all(t.m is None for t in queries))

    def explain(self, queries: list[TransformQuery], method: str = "auto") -> str:
        """The method, the reduction steps and the predicted multiply-adds."""
        from xform_search.operators.metrics import operation_counts

        name, r = self.plan(queries, method), max(len(t.q) for t in queries)
        costs = operation_counts(self.n, self.d, r, default_rows(self.d), min(self.n, 1000), 50, 1, 0.5)
        steps = {"exact": "scan", "sketch": "scan with sketch -> survivors -> exact", "index": "homogenise -> normalise -> hash -> probe -> exact", "cascade": "homogenise -> normalise -> hash -> probe -> sketch -> exact"}[name]
        return f"{name}: {steps}; per query multiply-adds " + ", ".join(f"{k} {v:.3g}" for k, v in costs.items())

    def one_length(self) -> bool:
        """Have all rows the same length, so that no coordinate needs to fill it?"""
        return self.longest - self.shortest <= 1e-6 * max(self.longest, 1e-300)

    def index(self, queries: list[TransformQuery], path: str | None = None, seed: int = 42, **how) -> KernelAgnosticIndex:
        """The stored index for such queries; hashed and written at the first call, opened from then on.

        Queries whose targets are all zero need no homogenised rows, and rows
        of one length none that are filled up.
        """
        linear = not any(t.q.any() for t in queries)
        if linear not in self.indexes:
            built = build_index(self.data, self.d, layout="inverted", homogenized=not linear, widened=not self.one_length(), seed=seed, **how)
            self.indexes[linear] = write_index(built, path or work_folder(self.data.sparkSession, "index"))
        return self.indexes[linear]

    def search(self, queries: list[TransformQuery], k: int = 50, method: str = "auto", recall: float = 0.8, where=None, seed: int = 42, index: KernelAgnosticIndex | str | None = None) -> DataFrame:
        """(qid, id, dist, rank). ``where`` filters rows before the search, below the scan's kernels; ``index``: an index or the folder of a stored one."""
        data = self.data if where is None else self.data.where(where)
        name = self.plan(queries, method)
        if name == "exact":
            return search_exact(data, queries, k)
        if name == "sketch":
            return search_sketch(data, queries, k, rule="calibrated", recall=recall, seed=seed)
        held = open_index(data.sparkSession, index) if isinstance(index, str) else index or self.index(queries, seed=seed)
        if where is not None and held.layout == "inline":
            raise ValueError("a filtered search needs an inverted or a stored index")
        held = replace(held, data=held.data.where(where)) if where is not None else held
        if name == "index":
            return search_index(held, queries, k)
        return search_cascade_below(held, queries, k, Sketch(default_rows(self.d), seed), recall)


def snr_profile(data: DataFrame, queries: list[TransformQuery], share: float = 1.0) -> DataFrame:
    """(qid, snr): the mean over rows of signal to noise of the lifted distance, 2|Mx|^2 / (|x|^4 + |M'M|^2)."""
    d = queries[0].d
    ms = [t.matrix for t in queries]
    gs = [float(np.square(m.T @ m).sum()) for m in ms]

    def run(batches):
        total, n = np.zeros(len(ms)), 0
        for _, x in blocks(batches, "vec", d, max(len(m) for m in ms)):
            four = np.square((x * x).sum(axis=1))
            for j, (m, g) in enumerate(zip(ms, gs, strict=True)):
                total[j] += (2 * np.square(x @ m.T).sum(axis=1) / (four + g)).sum()
            n += len(x)
        yield pa.RecordBatch.from_arrays([pa.array([t.qid for t in queries]), pa.array(total), pa.array([n] * len(ms))], ["qid", "s", "n"])

    rows = vectors(usable(data if share >= 1 else sampled(data, share), d))
    return rows.mapInArrow(run, "qid long, s double, n long").groupBy("qid").agg((F.sum("s") / F.sum("n")).alias("snr"))
