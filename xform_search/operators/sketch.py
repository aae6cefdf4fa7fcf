"""Row-sketch filter: a fixed Gaussian matrix shortens the query, not the data.

With S of l rows fixed once, the length of SMx - Sq estimates that of Mx - q
for l instead of r products a row. Rows are ranked by the estimate and only
survivors are scored exactly. No index is kept, so any later matrix can come.
"""

from __future__ import annotations

import math
from dataclasses import replace
from statistics import NormalDist

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from xform_search.functions.linalg import blocks
from xform_search.operators.scan import FOUND, Best, Stack, passes, sampled, shipped, topk, usable, vectors
from xform_search.plans.reduce import TransformQuery

#: d -> rows of the sketch, for dimensions with a known good value.
KNOWN_ROWS = {96: 15, 128: 15, 192: 20, 254: 15, 510: 30, 1022: 40, 4096: 40}


def default_rows(d: int) -> int:
    return KNOWN_ROWS.get(d, min(40, max(15, round(d / 26))))


class Sketch:
    """Column j depends on the seed and j only, so one sketch serves every number of query rows."""

    def __init__(self, rows: int, seed: int = 42):
        self.rows, self.seed = rows, seed

    def matrix(self, r: int) -> np.ndarray:
        return np.random.default_rng(self.seed).standard_normal((r, self.rows)).T

    def query(self, t: TransformQuery, scaled: bool = True) -> TransformQuery:
        s = self.matrix(len(t.q)) / (math.sqrt(self.rows) if scaled else 1.0)
        return replace(t, m=s @ t.matrix, q=s @ t.q, diag=None)


def chi_square_quantile(p: float, n: int) -> float:
    """Wilson and Hilferty's approximation."""
    z = NormalDist().inv_cdf(p)
    return n * (1 - 2 / (9 * n) + z * math.sqrt(2 / (9 * n))) ** 3


SURVIVORS = "qid long, id long, estimate double, dist double"
_SURVIVORS = pa.schema([("qid", pa.int64()), ("id", pa.int64()), ("estimate", pa.float64()), ("dist", pa.float64())])


def scored_survivors(data: DataFrame, queries: list[TransformQuery], sketch: Sketch, keep: int) -> DataFrame:
    """Of each query the ``keep`` rows with the smallest estimate, with exact distances: one scan, one small shuffle.

    A row that enters a task's best ``keep`` is scored exactly at once, so that
    a task holds numbers and no vectors; the cut over all tasks makes the
    answer independent of the partitioning.
    """
    out = None
    for group in passes(queries):
        short, full, d = Stack([sketch.query(t) for t in group]), [Stack([t]) for t in group], group[0].d
        get = shipped(data.sparkSession, (short, full), 8 * sum(0 if f.rows is None else f.rows.size for f in full))

        def run(batches, get=get, d=d):
            s, exact = get()
            best = Best(len(s.qids), [keep] * len(s.qids), 1)
            for part, x in blocks(batches, "vec", d, len(s.rows)):
                ids, score = part.column("id").to_numpy(), s.squared(x)
                for j in range(len(s.qids)):
                    at = best.enter(j, score[:, j])
                    if len(at):
                        best.add(j, score[at, j], ids[at], exact[j].squared(x[at]))
            for j, qid in enumerate(s.qids):
                if len(best.id[j]):
                    dist = np.sqrt(best.extra[j][:, 0])
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(dist), qid)), pa.array(best.id[j]), pa.array(np.sqrt(best.score[j])), pa.array(dist)], schema=_SURVIVORS)

        found = vectors(usable(data, d)).mapInArrow(run, SURVIVORS)
        own = topk(found, keep, "estimate").withColumnRenamed("rank", "place")
        out = own if out is None else out.unionByName(own)
    return out


#: Survivors of a query up to which a task holds them all.
HELD = 1000
#: Bits of a squared estimate that its bin leaves out: bins are a 128th of their values wide.
BIN_SHIFT = 45


def _bins(score: np.ndarray) -> np.ndarray:
    """Non-negative doubles order like their bits; the leading ones name a bin."""
    return (np.ascontiguousarray(score).view(np.uint64) >> np.uint64(BIN_SHIFT)).astype(np.int64)


class _Counts:
    """Rows of each query and bin that is met: between an estimate of zero and the others lie a hundred thousand bins."""

    def __init__(self):
        self.key, self.n, self.pending, self.waiting = np.zeros(0, np.int64), np.zeros(0, np.int64), [], 0

    def add(self, query: np.ndarray, bins: np.ndarray):
        self.pending.append(np.unique(query << (64 - BIN_SHIFT) | bins, return_counts=True))
        self.waiting += len(self.pending[-1][0])
        if self.waiting > max(1 << 17, len(self.key)):
            self.merge()

    def merge(self):
        key, n = (np.concatenate(c) for c in zip((self.key, self.n), *self.pending, strict=True))
        self.key, place = np.unique(key, return_inverse=True)
        self.n, self.pending, self.waiting = np.zeros(len(self.key), np.int64), [], 0
        np.add.at(self.n, place, n)

    def found(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Query, bin and number of rows."""
        self.merge()
        return self.key >> (64 - BIN_SHIFT), self.key & ((1 << (64 - BIN_SHIFT)) - 1), self.n


def search_kept(rows: DataFrame, queries: list[TransformQuery], sketch: Sketch, keep: int, k: int, fits=None) -> DataFrame:
    """The best k among the ``keep`` rows with the smallest estimates, for any ``keep``: two scans, in which a task holds k rows of a query.

    The first counts estimates by bins, which tells the bin where each query's
    cut lies. The second scores the rows below it at once and sends those of
    that bin along, of which the first by (estimate, id) fill up to ``keep``.
    ``rows``: (id, vec, ...); ``fits``: rows x queries of a batch, those that take part.
    """
    out = None
    for group in passes(queries):
        short, full, d = Stack([sketch.query(t) for t in group]), [Stack([t]) for t in group], group[0].d
        spark, size = rows.sparkSession, 8 * (0 if short.rows is None else short.rows.size)
        get, chosen = shipped(spark, short, size), (lambda part, own=[t.qid for t in group]: fits(part, own)) if fits else None

        def count(batches, get=get, d=d, chosen=chosen):
            s = get()
            held = _Counts()
            for part, x in blocks(batches, "vec", d, len(s.rows)):
                bins = _bins(s.squared(x))
                at = np.nonzero(chosen(part)) if chosen else (np.repeat(np.arange(len(x)), len(s.qids)), np.tile(np.arange(len(s.qids)), len(x)))
                held.add(at[1], bins[at])
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in held.found()], ["j", "bin", "n"])

        counted = rows.mapInArrow(count, "j long, bin long, n long").groupBy("j", "bin").agg(F.sum("n").alias("n"))
        before = F.sum("n").over(Window.partitionBy("j").orderBy("bin").rowsBetween(Window.unboundedPreceding, Window.currentRow)) - F.col("n")
        # of a query whose rows are fewer than ``keep`` the last bin, with room for all of it
        last = counted.withColumn("below", before).where(F.col("below") < keep).groupBy("j").agg(F.max_by("bin", "below").alias("bin"), F.max("below").alias("below")).collect()
        cut, room = np.full(len(group), -1, np.int64), {}
        for r in last:
            cut[r["j"]], room[group[r["j"]].qid] = r["bin"], keep - r["below"]
        more = shipped(spark, (short, full, cut), size + sum(8 * (0 if f.rows is None else f.rows.size) for f in full))

        def score(batches, more=more, d=d, chosen=chosen):
            s, exact, edge = more()
            best = Best(len(s.qids), [k] * len(s.qids))
            for part, x in blocks(batches, "vec", d, len(s.rows)):
                ids, estimate = part.column("id").to_numpy(), s.squared(x)
                bins = _bins(estimate)
                if chosen:
                    bins[~chosen(part)] = np.iinfo(np.int64).max
                for j in np.flatnonzero((bins <= edge).any(axis=0)):
                    at = np.flatnonzero(bins[:, j] <= edge[j])
                    dist = exact[j].squared(x[at])[:, 0]
                    sure = bins[at, j] < edge[j]
                    best.add(j, dist[sure], ids[at[sure]])
                    at, dist = at[~sure], np.sqrt(dist[~sure])
                    if len(at):
                        yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), s.qids[j])), pa.array(ids[at]), pa.array(np.sqrt(estimate[at, j])), pa.array(dist)], schema=_SURVIVORS)
            for j, qid in enumerate(s.qids):
                if len(best.id[j]):
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(best.id[j]), qid)), pa.array(best.id[j]), pa.array(np.full(len(best.id[j]), -1.0)), pa.array(np.sqrt(best.score[j]))], schema=_SURVIVORS)

        found = rows.mapInArrow(score, SURVIVORS).withColumn("sure", F.col("estimate") < 0)
        free = F.broadcast(spark.createDataFrame(list(room.items()), "qid long, room long"))
        place = F.row_number().over(Window.partitionBy("qid", "sure").orderBy("estimate", "id"))
        own = topk(found.withColumn("place", place).join(free, "qid").where("sure OR place <= room").select("qid", "id", "dist"), k)
        out = own if out is None else out.unionByName(own)
    return out


#: Rows of the sample that the number of survivors is estimated on.
SAMPLE_ROWS = 20_000


def calibrated_keep(data: DataFrame, queries: list[TransformQuery], sketch: Sketch, k: int, recall: float) -> int:
    """Survivors to keep for a target recall, from the places of the true best in a bounded sample of the rows."""
    n = data.count()
    share = min(1.0, max(20.0 * k, min(0.1 * n, SAMPLE_ROWS)) / max(1, n))
    some = sampled(data, share).cache()
    size = max(1, some.count())
    ranked = scored_survivors(some, queries, sketch, size).withColumn("true_rank", F.row_number().over(Window.partitionBy("qid").orderBy("dist", "id")))
    near = ranked.where(F.col("true_rank") <= max(1, math.ceil(k * share)))
    place = near.agg(F.percentile("place", F.lit(recall)).alias("p")).first()["p"] or k
    some.unpersist()
    return int(min(n, max(k, math.ceil(place / size * n))))


def thresholds(data: DataFrame, queries: list[TransformQuery], sketch: Sketch, k: int, recall: float) -> dict[int, float]:
    """Estimates up to which rows must be scored for the target recall.

    A pilot takes the 4k best estimates and scores them: its k-th exact length
    is no less than the true one. A row that long has an estimate below the
    chi-square quantile of the recall times it.
    """
    pilot = topk(scored_survivors(data, queries, sketch, 4 * k).select("qid", "id", "dist"), k)
    reach = {r["qid"]: r["d"] for r in pilot.groupBy("qid").agg(F.max("dist").alias("d")).collect()}
    factor = math.sqrt(chi_square_quantile(recall, sketch.rows) / sketch.rows)
    return {t.qid: reach.get(t.qid, 0.0) * factor for t in queries}


def search_below(data: DataFrame, queries: list[TransformQuery], sketch: Sketch, bounds: dict[int, float], k: int) -> DataFrame:
    """The best k of the rows whose estimate stays within the query's bound: exact lengths in the same scan, k rows held per query."""
    out = None
    for group in passes(queries):
        short, full, d = Stack([sketch.query(t) for t in group]), [Stack([t]) for t in group], group[0].d
        limit = np.array([bounds[t.qid] for t in group]) ** 2
        get = shipped(data.sparkSession, (short, full, limit), sum(8 * (0 if f.rows is None else f.rows.size) for f in full))

        def run(batches, get=get, d=d):
            s, exact, top = get()
            best = Best(len(s.qids), [k] * len(s.qids))
            for part, x in blocks(batches, "vec", d, len(s.rows)):
                ids, score = part.column("id").to_numpy(), s.squared(x)
                for j in range(len(s.qids)):
                    at = np.flatnonzero(score[:, j] <= top[j] * (1 + 1e-12))
                    if len(at):
                        best.add(j, exact[j].squared(x[at])[:, 0], ids[at])
            for j, qid in enumerate(s.qids):
                if len(best.id[j]):
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(best.id[j]), qid)), pa.array(best.id[j]), pa.array(np.sqrt(best.score[j]))], ["qid", "id", "dist"])

        own = topk(vectors(usable(data, d)).mapInArrow(run, FOUND), k)
        out = own if out is None else out.unionByName(own)
    return out


def search_sketch(data: DataFrame, queries: list[TransformQuery], k: int, rows: int | None = None, keep: int | None = None, rule: str = "keep", ratio: float = 1.5, recall: float = 0.8, seed: int = 42) -> DataFrame:
    """Approximate best k. Rules for survivors: ``keep`` (that many), ``ratio`` (estimates up to ratio times the k-th), ``calibrated`` (estimates up to what the target recall needs, from a pilot)."""
    sketch = Sketch(rows or default_rows(queries[0].d), seed)
    if rule == "calibrated":
        return search_below(data, queries, sketch, thresholds(data, queries, sketch, k, recall), k)
    keep = keep or 20 * k
    if rule == "keep" and keep > HELD:
        return search_kept(vectors(usable(data, queries[0].d)), queries, sketch, keep, k)
    alive = scored_survivors(data, queries, sketch, keep)
    if rule == "ratio":
        bound = F.max(F.when(F.col("place") <= k, F.col("estimate"))).over(Window.partitionBy("qid"))
        alive = alive.withColumn("bound", bound * ratio).where("estimate <= bound").drop("bound")
    return topk(alive.select("qid", "id", "dist"), k)
