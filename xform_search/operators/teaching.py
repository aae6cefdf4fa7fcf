"""Iterative teaching by hash lookup.

A linear learner with squared loss is led to the teacher's weights w* by the
example whose gradient step brings it nearest. On rows of one length, with
z = [x; y] and v = [w; -1], the distance after a step of size e is a constant
less the inner product of zz' with N, where N = 2e sym(vu') - e^2 V^2 vv' and
u = [w - w*; 0]. So the example is sought with vec(N) as query among lifted
points, and drawn at random among those that share its buckets.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from xform_search.operators.index import combine, probe_sequence
from xform_search.operators.qhash import QuadHash


def teach(data: DataFrame, d: int, target: np.ndarray, steps: int = 20, rate: float = 0.05, tables: int = 12, width: float = 4.0, n_probe: int = 4, seed: int = 1) -> list[float]:
    """Distance of the learner to ``target`` before each step. ``data``: id, vec of equal lengths, y. A step reads one bucket's worth of rows at most."""
    import pyarrow as pa

    from xform_search.functions.linalg import blocks

    family = QuadHash(d + 1, tables, width, "spectral", seed)
    points = data.select("id", F.concat(F.col("vec").cast("array<double>"), F.array("y")).alias("vec"))
    length2 = float(data.select(F.aggregate("vec", F.lit(0.0), lambda a, x: a + x * x).alias("v")).agg(F.max("v")).first()[0] or 1.0)

    def run(batches):
        for part, x in blocks(batches, "vec", d + 1, 4 * family.wide):
            b = combine(family.codes(family.raw(x)), 1)
            yield pa.RecordBatch.from_arrays([part.column("id"), part.column("vec"), pa.ListArray.from_arrays(pa.array(np.arange(0, b.size + 1, b.shape[1], dtype=np.int32)), pa.array(b.ravel()))], ["id", "vec", "buckets"])

    rows = points.mapInArrow(run, "id long, vec array<double>, buckets array<long>").persist()
    w, out = np.zeros(d), []
    rng = np.random.default_rng(seed)
    for _ in range(steps):
        gap = w - target
        out.append(float(np.linalg.norm(gap)))
        v, u = np.append(w, -1.0), np.append(gap, 0.0)
        # tr(Z N) from bilinear forms: 2e v'Zu - e^2 V^2 v'Zv
        raw = 2 * rate * family.bilinear(v, u) - rate**2 * length2 * family.bilinear(v, v)
        scale = length2 / max(1e-12, np.linalg.norm(2 * rate * np.outer(v, u) - rate**2 * length2 * np.outer(v, v)))
        probes = probe_sequence(raw * scale, family.offsets, width, 1, n_probe)
        hit = F.lit(False)
        for t, b in probes:
            hit = hit | (F.col("buckets")[t] == b)
        # one row by a hash of id and step among those that share a bucket
        picked = rows.where(hit).orderBy(F.xxhash64("id", F.lit(int(rng.integers(1 << 31))))).limit(8).collect()
        if not picked:
            break
        z = np.array([r["vec"] for r in picked])
        gain = [np.linalg.norm(w - 2 * rate * (p[:d] @ w - p[d]) * p[:d] - target) for p in z]
        best = z[int(np.argmin(gain))]
        w = w - 2 * rate * (best[:d] @ w - best[d]) * best[:d]
    rows.unpersist()
    return out
