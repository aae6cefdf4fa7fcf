"""Exact search: one pass of matrix products over blocks, the best k of each task, then of all.

Rows with a null vector, a null coordinate or another dimension take no part
(``rejected`` returns them). Ties go to the smaller id. An empty table gives
no rows.
"""

from __future__ import annotations

from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from xform_search.functions.linalg import blocks
from xform_search.plans.reduce import TransformQuery

#: Bytes of query matrices that one pass carries; more queries take more passes.
QUERY_BYTES = 64 << 20
#: Shuffle partitions from which the tasks' best rows are merged in two steps.
MERGE_FROM = 1000
#: Rows of a query matrix whose leading zeros are left out together.
STRETCH = 128


class Stack:
    """Queries as one matrix, so that one product scores a block against all of them."""

    def __init__(self, queries: list[TransformQuery]):
        self.qids = [t.qid for t in queries]
        self.ks = [t.k for t in queries]
        self.diagonal = [t.m is None for t in queries]
        self.dense = [k for k, t in enumerate(queries) if t.m is not None]
        # a single matrix isn't copied, it may be large
        self.rows = np.vstack([queries[k].m for k in self.dense]) if len(self.dense) > 1 else np.asarray(queries[self.dense[0]].m) if self.dense else None
        self.target = np.concatenate([queries[k].q for k in self.dense]) if self.dense else None
        self.edge = np.cumsum([0] + [len(queries[k].m) for k in self.dense])[:-1]
        self.weights = [(k, t.diag, t.q) for k, t in enumerate(queries) if t.m is None]

    @cached_property
    def pieces(self) -> list[tuple[int, np.ndarray, np.ndarray, np.ndarray, list[int]]]:
        """(first column, rows from it on, targets, edges, queries) of stretches of rows that begin with the same number
        of zeros, where these spare a good part of the products, as with triangular factors; else empty."""
        d, by_lead = self.rows.shape[1], {}
        if d < 2 * STRETCH:
            return []
        for k, low, high in zip(self.dense, self.edge, [*self.edge[1:], len(self.rows)], strict=True):
            for at in range(low, high, STRETCH):
                own = slice(at, min(high, at + STRETCH))
                used = np.flatnonzero(self.rows[own].any(axis=0))
                by_lead.setdefault((int(used[0]) if len(used) else d - 1) // STRETCH * STRETCH, []).append((k, own))
        if sum((d - lead) * (s.stop - s.start) for lead, held in by_lead.items() for _, s in held) > 0.8 * self.rows.size:
            return []
        return [
            (lead, np.vstack([self.rows[s, lead:] for _, s in held]), np.concatenate([self.target[s] for _, s in held]), np.cumsum([0] + [s.stop - s.start for _, s in held])[:-1], [k for k, _ in held])
            for lead, held in sorted(by_lead.items())
        ]

    def squared(self, x: np.ndarray) -> np.ndarray:
        """N x queries of squared lengths of Mx - q."""
        out = np.empty((len(x), len(self.qids)))
        if self.dense and self.pieces:
            out[:, self.dense] = 0.0
            for lead, rows, target, edge, of in self.pieces:
                gap = x[:, lead:] @ rows.T
                gap -= target
                np.square(gap, out=gap)
                part = np.add.reduceat(gap, edge, axis=1)
                for c, k in enumerate(of):
                    out[:, k] += part[:, c]
        elif self.dense:
            gap = x @ self.rows.T
            gap -= self.target
            np.square(gap, out=gap)
            out[:, self.dense] = np.add.reduceat(gap, self.edge, axis=1)
        for k, w, q in self.weights:
            gap = x * w - q
            out[:, k] = np.einsum("ij,ij->i", gap, gap)
        return out


def passes(queries: list[TransformQuery], limit: int = QUERY_BYTES):
    """The queries in groups whose matrices stay within the limit."""
    group, size = [], 0
    for t in queries:
        own = 8 * (t.d if t.m is None else t.m.size)
        if group and size + own > limit:
            yield group
            group, size = [], 0
        group.append(t)
        size += own
    if group:
        yield group


def shipped(spark, value, size: int):
    """A broadcast for what is large, else the value itself, travelling with the job; both behind ``get``."""
    if size > 1 << 20:
        held = spark.sparkContext.broadcast(value)
        return lambda: held.value
    return lambda: value


def sparse(data: DataFrame) -> bool:
    """Are the vectors structs of their dimension, places and values?"""
    return data.schema["vec"].dataType.typeName() == "struct"


def usable(data: DataFrame, d: int) -> DataFrame:
    """Rows whose vectors have d coordinates; the kernels leave out those with a null among them."""
    return data.where(F.col("vec").isNotNull() & ((F.col("vec.d") if sparse(data) else F.size("vec")) == d))


def complete(data: DataFrame, d: int) -> DataFrame:
    """The same without null coordinates, for plans that stay in columns."""
    return usable(data, d).where(~F.exists("vec", lambda x: x.isNull()))


def vectors(data: DataFrame, *more: str) -> DataFrame:
    """id (and more) and vec as floating-point arrays; floats, doubles and sparse vectors go to the kernels as they are."""
    if sparse(data):
        return data.select(*(more or ("id",)), "vec")
    kind = data.schema["vec"].dataType.elementType.typeName()
    vec = F.col("vec") if kind in ("float", "double") else F.col("vec").cast("array<double>")
    return data.select(*(more or ("id",)), vec.alias("vec"))


def rejected(data: DataFrame, d: int) -> DataFrame:
    return data.where(F.col("vec").isNull() | (F.size("vec") != d) | F.coalesce(F.exists("vec", lambda x: x.isNull()), F.lit(False)))


class Best:
    """The k smallest (score, id) of each query so far, with numbers carried along."""

    def __init__(self, queries: int, keep: list[int], carried: int = 0):
        self.keep = keep
        self.score = [np.zeros(0)] * queries
        self.id = [np.zeros(0, np.int64)] * queries
        self.extra = [np.zeros((0, carried))] * queries

    def enter(self, k: int, score: np.ndarray) -> np.ndarray:
        """Places of the scores that may be among the best."""
        return np.flatnonzero(score <= self.score[k][-1]) if len(self.score[k]) >= self.keep[k] else np.arange(len(score))

    def add(self, k: int, score: np.ndarray, ids: np.ndarray, extra: np.ndarray | None = None):
        good = self.enter(k, score)
        if not len(good):
            return
        s, i = np.concatenate((self.score[k], score[good])), np.concatenate((self.id[k], ids[good]))
        order = np.lexsort((i, s))[: self.keep[k]]
        self.score[k], self.id[k] = s[order], i[order]
        if extra is not None:
            self.extra[k] = np.concatenate((self.extra[k], extra[good]))[order]


FOUND = "qid long, id long, dist double"
_FOUND = pa.schema([("qid", pa.int64()), ("id", pa.int64()), ("dist", pa.float64())])


def topk(found: DataFrame, k: int, by: str = "dist") -> DataFrame:
    """The best k of each query with ranks.

    Every task sends its own best, so the rows of a query grow with the tasks;
    where these are many, parts of them are merged first.
    """
    parts = int(found.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    if parts >= MERGE_FROM:
        salt = F.pmod(F.xxhash64("id"), F.lit(int(parts**0.5)))
        first = Window.partitionBy("qid", "salt").orderBy(by, "id")
        found = found.withColumn("salt", salt).withColumn("rank", F.row_number().over(first)).where(F.col("rank") <= k).drop("salt", "rank")
    ranked = found.withColumn("rank", F.row_number().over(Window.partitionBy("qid").orderBy(by, "id")))
    return ranked.where(F.col("rank") <= k)


def search_exact(data: DataFrame, queries: list[TransformQuery], k: int | None = None) -> DataFrame:
    """(qid, id, dist, rank) of the k rows with the smallest length of Mx - q, for each query."""
    out = None
    for group in passes(queries):
        stack, d = Stack(group), group[0].d
        keep = [k or x for x in stack.ks]
        get = shipped(data.sparkSession, stack, 8 * (0 if stack.rows is None else stack.rows.size))

        def run(batches, get=get, keep=keep, d=d):
            s = get()
            best = Best(len(s.qids), keep)
            for part, x in blocks(batches, "vec", d, 0 if s.rows is None else len(s.rows)):
                ids, score = part.column("id").to_numpy(), s.squared(x)
                for j in range(len(s.qids)):
                    best.add(j, score[:, j], ids)
            for j, qid in enumerate(s.qids):
                if len(best.id[j]):
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(best.id[j]), qid)), pa.array(best.id[j]), pa.array(np.sqrt(best.score[j]))], schema=_FOUND)

        found = vectors(usable(data, d)).mapInArrow(run, FOUND)
        own = topk(found, max(keep))
        if len(set(keep)) > 1:
            own = own.join(F.broadcast(data.sparkSession.createDataFrame([(q, x) for q, x in zip(stack.qids, keep, strict=True)], "qid long, keep int")), "qid").where("rank <= keep").drop("keep")
        out = own if out is None else out.unionByName(own)
    return out


#: Bytes and number of rows asked in one pass, and numbers of a tile of scores.
ASKED_BYTES, ASKED_ROWS, TILE = 8 << 20, 16384, 1 << 20


def nearest(rows: DataFrame, qids: np.ndarray, asked: np.ndarray, k: int) -> DataFrame:
    """(qid, id, dist) of each task's k nearest rows to each asked vector.

    A tile of rows and queries is scored by one product, |x|^2 - 2xq + |q|^2. Pairs that this
    leaves within a query's k-th distance so far, rounding allowed for, are scored exactly.
    """
    d = asked.shape[1]
    get = shipped(rows.sparkSession, (qids, asked), asked.nbytes)

    def run(batches):
        names, q = get()
        count, length = len(q), np.einsum("ij,ij->i", q, q)
        wide = np.vstack([-2 * q.T, np.ones(count), length])
        bound, final = np.full(count, np.inf), np.full(count, np.iinfo(np.int64).max)
        held, pending, waiting = (np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)), [], 0

        def merge():
            nonlocal held, pending, waiting
            j, ids, dist = (np.concatenate(c) for c in zip(held, *pending, strict=True))
            order = np.lexsort((ids, dist, j))
            j, ids, dist = j[order], ids[order], dist[order]
            place = np.arange(len(j)) - np.searchsorted(j, j)
            last = (place == k - 1) & ~np.isnan(dist)
            bound[j[last]], final[j[last]] = dist[last], ids[last]
            good = place < k
            held, pending, waiting = (j[good], ids[good], dist[good]), [], 0

        step = max(1, min(1024, TILE // 1024))
        for part, whole in blocks(batches, "vec", d):
            every = part.column("id").to_numpy()
            for at in range(0, len(whole), step):
                x, ids = whole[at : at + step], every[at : at + step]
                own = np.einsum("ij,ij->i", x, x)
                left, slack = np.hstack([x, own[:, None], np.ones((len(x), 1))]), own.max()
                for c in range(0, count, max(1, TILE // step)):
                    span = slice(c, min(count, c + max(1, TILE // step)))
                    score, margin = left @ wide[:, span], 1e-11 * (slack + length[span])
                    top = bound[span]
                    if len(x) >= k and np.isinf(top).any():
                        # no query of the tile needs more than what its k-th row allows
                        top = np.fmin(top, np.partition(score, k - 1, axis=0)[k - 1] + margin)
                    # what isn't a number stays in
                    pairs = np.nonzero(~(score > top + margin))
                    for f in range(0, len(pairs[0]), 1 << 16):
                        r, j = (p[f : f + (1 << 16)] for p in pairs)
                        j = j + c
                        gap = x[r] - q[j]
                        dist, i = np.einsum("ij,ij->i", gap, gap), ids[r]
                        # of many equal rows only those that can still enter
                        good = ~((dist > bound[j]) | ((dist == bound[j]) & (i > final[j])))
                        pending.append((j[good], i[good], dist[good]))
                        waiting += int(good.sum())
                        if waiting > max(TILE // 16, len(held[0]) // 2):
                            merge()
        if pending:
            merge()
        for at in range(0, len(held[0]), 1 << 16):
            j, ids, dist = (c[at : at + (1 << 16)] for c in held)
            yield pa.RecordBatch.from_arrays([pa.array(names[j]), pa.array(ids), pa.array(np.sqrt(dist))], schema=_FOUND)

    return vectors(usable(rows, d)).mapInArrow(run, FOUND)


def search_rows(data: DataFrame, own: DataFrame, u: np.ndarray, k: int, block: int | None = None) -> DataFrame:
    """(qid, id, dist, rank): for each row of ``own`` its k nearest others under the kernel U'U.

    The table is projected and written once, dealt out evenly. The rows come to
    the driver in blocks of bounded size; a block is one pass over the written
    table, and its results are written before the next.
    """
    from xform_search.sources.folders import work_folder

    spark, folder, table = data.sparkSession, work_folder(data.sparkSession, "rows"), work_folder(data.sparkSession, "projected")
    block = block or max(512, min(ASKED_ROWS, ASKED_BYTES // (8 * max(1, len(u)))))
    project_dataset(data, u).repartition(max(2, spark.sparkContext.defaultParallelism)).write.parquet(table)
    projected = spark.read.schema("id long, vec array<double>").parquet(table)
    spark.createDataFrame([], "qid long, id long, dist double, rank int").write.parquet(folder)
    held: list[tuple[int, list[float]]] = []

    def act():
        qids, asked = np.array([i for i, _ in held], np.int64), np.array([v for _, v in held], float)
        found = topk(nearest(projected, qids, asked, k + 1), k + 1).where("qid <> id").drop("rank")
        topk(found, k).write.mode("append").parquet(folder)
        held.clear()

    for r in project_dataset(own, u).orderBy("id").toLocalIterator():
        held.append((r["id"], r["vec"]))
        if len(held) == block:
            act()
    if held:
        act()
    return spark.read.parquet(folder)


def verify(candidates: DataFrame, data: DataFrame, queries: list[TransformQuery], k: int) -> DataFrame:
    """Exact distances of (qid, id) pairs and the best k: one join by id, in which Spark sends the pairs where it finds them small."""
    d = queries[0].d
    by_id = {t.qid: Stack([t]) for t in queries}
    get = shipped(data.sparkSession, by_id, sum(8 * s.rows.size for s in by_id.values() if s.rows is not None))
    joined = candidates.select("qid", "id").join(vectors(usable(data, d)), "id")

    def run(batches):
        stacks = get()
        for part, x in blocks(batches, "vec", d):
            qid = part.column("qid").to_numpy()
            dist = np.empty(len(qid))
            for q in np.unique(qid):
                at = np.flatnonzero(qid == q)
                dist[at] = np.sqrt(stacks[int(q)].squared(x[at])[:, 0])
            yield pa.RecordBatch.from_arrays([part.column("qid"), part.column("id"), pa.array(dist)], schema=_FOUND)

    return topk(joined.select("qid", "id", "vec").mapInArrow(run, FOUND), k)


def sampled(data: DataFrame, share: float) -> DataFrame:
    """A share of the rows by a multiplicative hash of the id: the same rows on any partitioning."""
    return data.where(F.expr(f"pmod(id * 2654435761, 4294967296) < {int(share * 4294967296)}"))


def search_partial(data: DataFrame, queries: list[TransformQuery], share: float, k: int | None = None) -> DataFrame:
    """Exact search in a share of the rows; its recall is about that share."""
    return search_exact(sampled(data, share), queries, k)


def search_native(data: DataFrame, query: TransformQuery, k: int) -> DataFrame:
    """The exact search of one query in column functions only, for small d."""
    from xform_search.functions.vectors import numbers, transformed_distance

    rows = F.array(*[numbers(r) for r in query.matrix])
    scored = complete(data, query.d).select(F.lit(query.qid).cast("long").alias("qid"), "id", transformed_distance(rows, F.col("vec").cast("array<double>"), numbers(query.q)).alias("dist"))
    return topk(scored, k)


def project_dataset(data: DataFrame, u: np.ndarray) -> DataFrame:
    """The table with U x for x: a static kernel's L2 form."""
    d = u.shape[1]

    def run(batches):
        for part, x in blocks(batches, "vec", d, len(u)):
            y = x @ u.T
            flat = pa.ListArray.from_arrays(pa.array(np.arange(0, y.size + 1, max(1, y.shape[1]), dtype=np.int32)), pa.array(y.ravel()))
            yield pa.RecordBatch.from_arrays([part.column("id"), flat], ["id", "vec"])

    return vectors(usable(data, d)).mapInArrow(run, "id long, vec array<double>")
