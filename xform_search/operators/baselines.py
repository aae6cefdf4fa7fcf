"""What the searches are measured against: rebuilt, lazily rebuilt and per-job indexes, and cosine-map hashing."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from xform_search.functions.linalg import blocks, psd_factor
from xform_search.operators.qhash import GaussianHash
from xform_search.operators.index import Probed, combine, hit_counts, probe_sequence, probed_search
from xform_search.operators.scan import project_dataset, sampled, topk, usable, vectors, verify
from xform_search.operators.sketch import Sketch
from xform_search.plans.reduce import TransformQuery, kernel_factor, mahalanobis_query
from xform_search.sources.folders import drop, written


def l2_buckets(vectors: DataFrame, family: GaussianHash, per_table: int) -> DataFrame:
    """(tbl, bucket, id) of plain vectors."""

    def run(batches):
        for part, y in blocks(batches, "vec", family.d, family.count):
            b = combine(np.floor((family.raw(y) + family.drawn[1]) / family.width).astype(np.int64), per_table)
            yield pa.RecordBatch.from_arrays([part.column("id"), pa.ListArray.from_arrays(pa.array(np.arange(0, b.size + 1, b.shape[1], dtype=np.int32)), pa.array(b.ravel()))], ["id", "buckets"])

    rows = vectors.mapInArrow(run, "id long, buckets array<long>")
    return rows.select("id", F.posexplode("buckets").alias("tbl", "bucket")).select("tbl", "bucket", "id")


def l2_candidates(rows: DataFrame, family: GaussianHash, per_table: int, targets: dict[int, np.ndarray], n_probe: int) -> DataFrame:
    probes = [(q, t, b) for q, y in targets.items() for t, b in probe_sequence(family.raw(y[None, :])[0], family.drawn[1], family.width, per_table, n_probe)]
    wanted = rows.sparkSession.createDataFrame(probes, "qid long, tbl int, bucket long")
    return rows.join(F.broadcast(wanted), ["tbl", "bucket"]).groupBy("qid", "id").agg(F.min("tbl").alias("first_table"))


def drift(a: np.ndarray, b: np.ndarray) -> float:
    """How far kernel a is from the indexed kernel b."""
    return float(np.linalg.norm(a - b) / max(1e-300, np.linalg.norm(b)))


@dataclass
class RebuildSearcher:
    """A hash index on U(x) for a kernel U'U; rebuilt when the kernel has moved more than ``tau`` (0: at every change).

    Between rebuilds the old index finds candidates and the current kernel
    ranks them; ``sketch`` puts the row-sketch filter between the two.
    """

    data: DataFrame
    d: int
    tables: int = 20
    per_table: int = 2
    width: float = 1.0
    n_probe: int = 4
    tau: float = 0.0
    sketch: Sketch | None = None
    keep: int = 200
    seed: int = 42
    kernel: np.ndarray | None = None
    log: list[dict] = field(default_factory=list)
    folder: str | None = None
    rows: DataFrame | None = None

    def _rebuild(self, sigma: np.ndarray) -> None:
        self.kernel, self.u = sigma, kernel_factor(sigma)
        self.family = GaussianHash(len(self.u), self.tables * self.per_table, self.width, self.seed)
        self.close()
        self.folder, self.rows = written(self._coded(), "coded")

    def close(self) -> None:
        """The index's rows go."""
        if self.folder is not None:
            drop(self.data.sparkSession, self.folder)
        self.folder = self.rows = None

    def _coded(self) -> DataFrame:
        """(id, vec, buckets): t'Ux is (U't)'x, so the functions go through the kernel instead of the rows, and each row stays beside its buckets."""
        (lines, offsets), width, per_table, d = self.family.drawn, self.family.width, self.per_table, self.d
        turned, rows = lines @ self.u, vectors(usable(self.data, d))

        def run(batches):
            for part, x in blocks(batches, "vec", d, len(turned)):
                b = combine(np.floor((x @ turned.T + offsets) / width).astype(np.int64), per_table)
                yield pa.RecordBatch.from_arrays([part.column("id"), part.column("vec"), pa.ListArray.from_arrays(pa.array(np.arange(0, b.size + 1, b.shape[1], dtype=np.int32)), pa.array(b.ravel()))], ["id", "vec", "buckets"])

        return rows.mapInArrow(run, f"id long, vec {rows.schema['vec'].dataType.simpleString()}, buckets array<long>")

    def search(self, qid: int, sigma: np.ndarray, q: np.ndarray, k: int) -> DataFrame:
        return next(self.search_run([(qid, sigma, q)], k))[1]

    def search_run(self, queries, k: int):
        """(number of candidates in parts, results) for each run of the queries (qid, kernel, target) that one index serves; read them before the next run, which may rebuild."""
        held: list[tuple[int, np.ndarray, np.ndarray]] = []
        for qid, sigma, q in queries:
            moved = np.inf if self.kernel is None else drift(sigma, self.kernel)
            missed = moved > self.tau
            if missed and held:
                yield self._found(held, k)
                held = []
            began = time.perf_counter()
            if missed:
                self._rebuild(sigma)
            self.log.append({"qid": qid, "drift": None if np.isinf(moved) else moved, "reindexed": int(missed), "reindex_s": time.perf_counter() - began if missed else 0.0})
            held.append((qid, sigma, q))
        if held:
            yield self._found(held, k)

    def _found(self, queries: list[tuple[int, np.ndarray, np.ndarray]], k: int) -> tuple[DataFrame, DataFrame]:
        """One scan finds, filters and verifies; (n) of the first sums up to the number of candidates."""
        f = self.family
        probes = {qid: probe_sequence(f.raw((self.u @ q)[None, :])[0], f.drawn[1], f.width, self.per_table, self.n_probe) for qid, _, q in queries}
        asked = [mahalanobis_query(qid, sigma, q, k) for qid, sigma, q in queries]
        probed = Probed(probes, [t.qid for t in asked], self.tables)
        filtered = None if self.sketch is None else (self.sketch, self.keep, None)
        return hit_counts(self.rows, probed), probed_search(self.rows, probed, asked, k, filtered=filtered)


def per_job_search(data: DataFrame, kernels: dict[int, np.ndarray], queries: list[tuple[int, int, np.ndarray]], k: int, tables: int = 8, per_table: int = 1, width: float = 1.0, n_probe: int = 4, seed: int = 42) -> DataFrame:
    """One static index for each job; queries are (qid, job, q). The indexes' sizes add up with the jobs."""
    out = None
    for job, sigma in kernels.items():
        own = [(qid, q) for qid, j, q in queries if j == job]
        if not own:
            continue
        u = psd_factor(sigma)
        family = GaussianHash(len(u), tables * per_table, width, seed + job)
        rows = l2_buckets(project_dataset(data, u), family, per_table)
        found = l2_candidates(rows, family, per_table, {qid: u @ q for qid, q in own}, n_probe)
        part = verify(found, data, [mahalanobis_query(qid, sigma, q, k) for qid, q in own], k)
        out = part if out is None else out.unionByName(part)
    return out


def cosine_map(data: DataFrame, delta: float) -> DataFrame:
    """[cos dx, sin dx] of each coordinate: inner products with the weighted map of a query fall as the weighted distance grows, near zero."""
    x = F.col("vec").cast("array<double>")
    return data.withColumn("vec", F.concat(F.transform(x, lambda v: F.cos(v * delta)), F.transform(x, lambda v: F.sin(v * delta))))


def cosine_query(weights: np.ndarray, q: np.ndarray, delta: float) -> np.ndarray:
    return np.concatenate((weights**2 * np.cos(delta * q), weights**2 * np.sin(delta * q)))


def good_delta(data: DataFrame, reach: float | None = None) -> float:
    """A scale at which differences of coordinates stay in the cosine's good range."""
    if reach is None:
        some = sampled(data, 0.1).select(F.array_max(F.col("vec").cast("array<double>")).alias("h"), F.array_min(F.col("vec").cast("array<double>")).alias("l"))
        r = some.agg(F.max("h").alias("h"), F.min("l").alias("l")).first()
        reach = (r["h"] - r["l"]) if r["h"] is not None else 1.0
    return float(np.pi / (4 * max(reach, 1e-9)))


def search_cosine_map(data: DataFrame, queries: list[TransformQuery], k: int, delta: float, tables: int = 20, per_table: int = 1, width: float = 1.0, n_probe: int = 4, seed: int = 42) -> DataFrame:
    """Weighted queries by hashing the cosine map; both sides are scaled to one length for the hash."""
    return verify(cosine_candidates(data, queries, delta, tables, per_table, width, n_probe, seed), data, queries, k)


def cosine_candidates(data: DataFrame, queries: list[TransformQuery], delta: float, tables: int = 20, per_table: int = 1, width: float = 1.0, n_probe: int = 4, seed: int = 42) -> DataFrame:
    d = queries[0].d
    mapped = cosine_map(usable(data, d), delta).select("id", "vec")
    length = float(np.sqrt(d))
    family = GaussianHash(2 * d, tables * per_table, width, seed)
    targets = {}
    for t in queries:
        w = t.diag
        y = cosine_query(w, np.divide(t.q, w, out=np.zeros_like(t.q), where=w != 0), delta)
        targets[t.qid] = y / max(1e-300, np.linalg.norm(y)) * length
    return l2_candidates(l2_buckets(mapped, family, per_table), family, per_table, targets, n_probe)


__all__ = ["RebuildSearcher", "cosine_candidates", "cosine_map", "cosine_query", "drift", "good_delta", "l2_buckets", "l2_candidates", "per_job_search", "search_cosine_map", "topk"]
