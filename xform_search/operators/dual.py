"""The dual problem: the table holds matrices (M_j, q_j), a query is one vector x.

Objects are rows (obj_id, r, m, q): the matrix's number of rows, its values
row by row, and its target.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from xform_search.operators.index import combine, probe_sequence
from xform_search.operators.qhash import QuadHash
from xform_search.operators.scan import Best, topk
from xform_search.operators.sketch import Sketch

OBJECTS = "obj_id long, r int, m array<double>, q array<double>"
MODES = ("min_dist", "min_proj", "max_proj")


def matrices(part: pa.RecordBatch, d: int):
    """(positions, r x d blocks, targets) of the batch's objects, grouped by their number of rows."""
    r = part.column("r").to_numpy()
    m, q = part.column("m"), part.column("q")
    for size in np.unique(r):
        at = np.flatnonzero(r == size)
        take = pa.array(at)
        yield at, np.asarray(m.take(take).flatten()).reshape(len(at), int(size), d), np.asarray(q.take(take).flatten()).reshape(len(at), int(size))


def dual_form(objects: DataFrame, mode: str, d: int) -> DataFrame:
    """Subspaces (A, b) with orthonormal rows as the (M, q) that a mode minimises; ``min_proj`` keeps A and is scored by what A leaves of x."""
    if mode == "min_dist":
        return objects
    return objects.withColumn("q", F.transform("q", lambda x: x * 0))


def search_dual(objects: DataFrame, points: dict[int, np.ndarray], k: int, mode: str = "min_dist") -> DataFrame:
    """(qid, id, dist, rank): for each point the k objects with the smallest length, exactly.

    ``min_dist``: of Mx - q; ``min_proj``: of the part of x along the subspace;
    ``max_proj``: of the part across it, so that the largest projection comes first.
    """
    qids, x = list(points), np.array(list(points.values()))
    d = x.shape[1]

    def run(batches):
        best = Best(len(qids), [k] * len(qids))
        for part in batches:
            ids = part.column("obj_id").to_numpy()
            for at, m, q in matrices(part, d):
                gap = np.einsum("nrd,kd->nkr", m, x) - (q[:, None, :] if mode == "min_dist" else 0.0)
                score = np.square(gap).sum(axis=2)
                if mode == "min_proj":
                    score = np.maximum((x * x).sum(axis=1)[None, :] - score, 0.0)
                for j in range(len(qids)):
                    best.add(j, score[:, j], ids[at])
        for j, qid in enumerate(qids):
            if len(best.id[j]):
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(best.id[j]), qid)), pa.array(best.id[j]), pa.array(np.sqrt(best.score[j]))], ["qid", "id", "dist"])

    good = objects.where(F.size("m") == F.col("r") * d)
    return topk(good.mapInArrow(run, "qid long, id long, dist double"), k)


def largest_frobenius(objects: DataFrame, d: int) -> float:
    """The largest length of M'M over the objects with their targets taken in."""

    def run(batches):
        top = 0.0
        for part in batches:
            for _, m, q in matrices(part, d):
                wide = np.concatenate((m, -q[:, :, None]), axis=2)
                g = np.einsum("nrd,nre->nde", wide, wide)
                top = max(top, float(np.sqrt(np.square(g).sum(axis=(1, 2)).max(initial=0.0))))
        yield pa.RecordBatch.from_arrays([pa.array([top])], ["top"])

    return objects.mapInArrow(run, "top double").agg(F.max("top").alias("t")).first()["t"] or 0.0


def to_dual_matrix_only(objects: DataFrame, d: int, bound: float | None = None) -> tuple[DataFrame, float]:
    """Objects of one length: the target as a column, and one more row that fills up; points become [x, 1, 0]."""
    b = largest_frobenius(objects, d) if bound is None else bound
    out_d = d + 2

    def run(batches):
        for part in batches:
            rows = {}
            for at, m, q in matrices(part, d):
                n, r = len(at), m.shape[1]
                wide = np.concatenate((m, -q[:, :, None]), axis=2)
                g = np.einsum("nrd,nre->nde", wide, wide)
                fill = np.maximum(b * b - np.square(g).sum(axis=(1, 2)), 0.0) ** 0.25
                full = np.zeros((n, r + 1, out_d))
                full[:, :r, : d + 1] = wide
                full[:, r, d + 1] = fill
                for k, i in enumerate(at.tolist()):
                    rows[i] = full[k].ravel()
            order = [rows[i] for i in range(part.num_rows)]
            r = part.column("r").to_numpy() + 1
            yield pa.RecordBatch.from_arrays([part.column("obj_id"), pa.array(r, pa.int32()), pa.array(order, pa.list_(pa.float64())), pa.array([np.zeros(x) for x in r], pa.list_(pa.float64()))], ["obj_id", "r", "m", "q"])

    return objects.select("obj_id", "r", "m", "q").mapInArrow(run, OBJECTS), b


def dual_codes(objects: DataFrame, family: QuadHash, per_table: int) -> DataFrame:
    """(tbl, bucket, id): the objects' buckets, hashed row by row of their matrices."""
    d = family.d

    def run(batches):
        for part in batches:
            raw = np.zeros((part.num_rows, family.count))
            for at, m, _ in matrices(part, d):
                n, r, _ = m.shape
                raw[at] = -family.raw(m.reshape(n * r, d)).reshape(n, r, -1).sum(axis=1)
            b = combine(family.codes(raw), per_table)
            yield pa.RecordBatch.from_arrays([part.column("obj_id"), pa.ListArray.from_arrays(pa.array(np.arange(0, b.size + 1, b.shape[1], dtype=np.int32)), pa.array(b.ravel()))], ["id", "buckets"])

    rows = objects.mapInArrow(run, "id long, buckets array<long>")
    return rows.select("id", F.posexplode("buckets").alias("tbl", "bucket")).select("tbl", "bucket", "id")


def search_dual_index(objects: DataFrame, points: dict[int, np.ndarray], k: int, tables: int = 20, per_table: int = 1, width: float = 1.0, n_probe: int = 4, kind: str = "spectral", seed: int = 42, bound: float | None = None) -> DataFrame:
    """Candidates from the objects' buckets, then exact lengths. The query is the lifted point, unshifted: a shift would add each matrix's own trace."""
    d = len(next(iter(points.values())))
    shaped, _ = to_dual_matrix_only(objects, d, bound)
    family = QuadHash(d + 2, tables * per_table, width, kind, seed)
    probes = []
    for qid, x in points.items():
        raw = family.raw(np.concatenate((x, [1.0, 0.0]))[None, :])[0]
        probes += [(qid, t, b) for t, b in probe_sequence(raw, family.offsets, width, per_table, n_probe)]
    wanted = objects.sparkSession.createDataFrame(probes, "qid long, tbl int, bucket long")
    hits = dual_codes(shaped, family, per_table).join(F.broadcast(wanted), ["tbl", "bucket"]).select("qid", "id").distinct()
    joined = hits.join(objects.withColumnRenamed("obj_id", "id"), "id")

    def run(batches):
        for part in batches:
            qid, dist = part.column("qid").to_numpy(), np.empty(part.num_rows)
            for at, m, q in matrices(part, d):
                x = np.array([points[int(i)] for i in qid[at]])
                dist[at] = np.sqrt(np.square(np.einsum("nrd,nd->nr", m, x) - q).sum(axis=1))
            yield pa.RecordBatch.from_arrays([part.column("qid"), part.column("id"), pa.array(dist)], ["qid", "id", "dist"])

    return topk(joined.select("qid", "id", "r", "m", "q").mapInArrow(run, "qid long, id long, dist double"), k)


def build_dual_sketch(objects: DataFrame, d: int, rows: int = 15, seed: int = 42) -> DataFrame:
    """The objects with l sketched rows instead of their own: the dual form of the row-sketch filter, kept as an index."""
    sketch = Sketch(rows, seed)

    def run(batches):
        for part in batches:
            out_m, out_q = [None] * part.num_rows, [None] * part.num_rows
            for at, m, q in matrices(part, d):
                s = sketch.matrix(m.shape[1]) / np.sqrt(rows)
                for k, i in enumerate(at.tolist()):
                    out_m[i], out_q[i] = (s @ m[k]).ravel(), s @ q[k]
            yield pa.RecordBatch.from_arrays([part.column("obj_id"), pa.array(np.full(part.num_rows, rows), pa.int32()), pa.array(out_m, pa.list_(pa.float64())), pa.array(out_q, pa.list_(pa.float64()))], ["obj_id", "r", "m", "q"])

    return objects.select("obj_id", "r", "m", "q").mapInArrow(run, OBJECTS)


def search_dual_sketch(objects: DataFrame, sketched: DataFrame, points: dict[int, np.ndarray], k: int, keep: int) -> DataFrame:
    """Rank the sketched objects, then score the ``keep`` best of each point exactly."""
    d = len(next(iter(points.values())))
    alive = search_dual(sketched, points, keep).select("qid", "id")
    joined = alive.join(objects.withColumnRenamed("obj_id", "id"), "id").select("qid", "id", "r", "m", "q")

    def run(batches):
        for part in batches:
            qid, dist = part.column("qid").to_numpy(), np.empty(part.num_rows)
            for at, m, q in matrices(part, d):
                x = np.array([points[int(i)] for i in qid[at]])
                dist[at] = np.sqrt(np.square(np.einsum("nrd,nd->nr", m, x) - q).sum(axis=1))
            yield pa.RecordBatch.from_arrays([part.column("qid"), part.column("id"), pa.array(dist)], ["qid", "id", "dist"])

    return topk(joined.mapInArrow(run, "qid long, id long, dist double"), k)


__all__ = ["build_dual_sketch", "dual_form", "search_dual", "search_dual_index", "search_dual_sketch", "to_dual_matrix_only"]
