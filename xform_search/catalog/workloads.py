"""The experiments, re-expressed on the given tables."""

from __future__ import annotations

import itertools
import time
from contextlib import ExitStack

import numpy as np
from pyspark.sql import Window
from pyspark.sql import functions as F

from xform_search.catalog import sqlgen as S
from xform_search.catalog.search import K, kernels, shown, spots, weighted
from xform_search.functions import vectors as V
from xform_search.functions.directions import basis_bytes, main_directions
from xform_search.operators import baselines as B
from xform_search.operators import dual as D
from xform_search.operators import index as I
from xform_search.operators import metrics as M
from xform_search.operators import qhash as H
from xform_search.operators import scan, sketch, teaching
from xform_search.plans import reduce as R
from xform_search.sources import features
from xform_search.sources.features import embeddings
from xform_search.sources.folders import stored, wide_rows, work_folder
from xform_search.streaming import loops

OUT: dict = {}
SQL: dict = {}
TARGETS = (0.4, 0.5, 0.6, 0.7, 0.8)


def add(name, query, sql=None):
    OUT[name] = query
    if sql is not None:
        SQL[name] = sql


def timed(make):
    """(seconds, rows) of an action."""
    began = time.perf_counter()
    rows = make().collect()
    return time.perf_counter() - began, rows


def pool_and_rest(data, limit: int = 400, every: int = 10):
    """Query vectors (ids that ``every`` divides, a bounded number) and the rows they are not among."""
    pool = [r["vec"] for r in data.where(f"id % {every} = 0").orderBy(F.xxhash64("id")).select("vec").limit(limit).collect()]
    return np.array([features.dense(v, v.d) if scan.sparse(data) else v for v in pool], float), data.where(f"id % {every} <> 0")


def span_queries(pool: np.ndarray, rho: int, count: int, k: int, seed: int = 0) -> list[R.TransformQuery]:
    """Affine spans of rho + 1 pool rows; drawn anew where they depend on each other."""
    out, rng = [], np.random.default_rng([seed, rho])
    while len(out) < count:
        try:
            out.append(R.subspace_min_dist(len(out), R.Subspace.through(pool[rng.choice(len(pool), rho + 1, replace=len(pool) <= rho)]), k))
        except ValueError:
            continue
    return out


def at_targets(found_curve, label: dict) -> list[tuple]:
    """The first number of tables that reaches each target recall."""
    return reached([(r["tables"], r["recall"], r["selectivity"]) for r in found_curve.orderBy("tables").collect()], label)


def reached(rows: list[tuple], label: dict) -> list[tuple]:
    """The same of (tables, recall, selectivity) in ascending order."""
    out = []
    for target in TARGETS:
        tables, recall, share = next((r for r in rows if r[1] >= target), (None, None, None))
        out.append((*label.values(), target, tables, None if tables is None else float(share), None if tables is None else float(share / recall)))
    return out


def rho_sweep(spark, data, d: int, rhos=(1, 3, 7, 15, 31), count: int = 100, tables: int = 100, n_probe: int = 8):
    """Selectivity of the index at each target recall, by dimension of the subspaces; ``data``: (id, vec).

    Of two shapes of tables, many functions to a table (each separates little
    at a low signal) and few, a target takes the one that reaches it at the
    smaller selectivity; a curve that ends below a target is given its last
    step, the scan of all rows, as a user would.
    """
    pool, data = pool_and_rest(data)
    data = data.persist()
    n = data.count()
    k = min(50, max(5, n // 50))
    qs = {rho: span_queries(pool, rho, count, k) for rho in rhos}
    truth: dict[int, dict[int, list[int]]] = {rho: {} for rho in rhos}
    for rho, own in qs.items():
        for r in scan.search_exact(data, own, k).select("qid", "id").collect():
            truth[rho].setdefault(r["qid"], []).append(r["id"])
    best: dict[tuple, tuple] = {}
    for per_table in (8, 5):
        index = I.build_index(data, d, tables, per_table, "auto", layout="inline")
        for rho, found in zip(rhos, I.recall_curves(index, [qs[rho] for rho in rhos], [truth[rho] for rho in rhos], n_probe), strict=True):
            for row in reached(found, {"rho": rho}):
                known = best.get(row[:2])
                if row[3] is not None and (known is None or row[3] < known[3]):
                    best[row[:2]] = (*row, per_table)
    out = [best.get((rho, t), (rho, t, None, 1.0, 1.0, None)) for rho in rhos for t in TARGETS]
    data.unpersist()
    return spark.createDataFrame([(d, n, *x) for x in out], "d long, n long, rho long, target double, tables long, selectivity double, ratio double, per_table long")


def method_times(spark, data, qs, k, keep, rows, index=None):
    """(method, seconds, recall, selectivity) of the exact scan, the row sketch and, with an index, the index and the cascade."""
    n = data.count()
    t, truth = timed(lambda: scan.search_exact(data, qs, k))
    true = {(r["qid"], r["id"]) for r in truth}
    out = [("exact", t, 1.0, 1.0)]
    share = lambda got: len({(r["qid"], r["id"]) for r in got} & true) / max(1, len(true))
    t, got = timed(lambda: sketch.search_sketch(data, qs, k, rows, keep))
    out.append(("sketch", t, share(got), min(1.0, keep / max(1, n))))
    if index is not None:
        found = I.candidate_count(index, qs) / max(1, n * len(qs))
        t, got = timed(lambda: I.search_index(index, qs, k))
        out.append(("index", t, share(got), found))
        t, got = timed(lambda: I.search_cascade(index, qs, k, sketch.Sketch(rows), keep))
        out.append(("cascade", t, share(got), min(found, keep / max(1, n))))
    return out


def filter_and_cascade(spark, data, d: int, rho: int = 3, count: int = 20, rows: int = 15):
    """Row sketch, index and cascade against the exact scan; t1_s: hashing the queries and reading out candidates, t2_s: filtering and verifying them."""
    pool, data = pool_and_rest(data)
    data = data.persist()
    n = data.count()
    index = I.build_index(data, d, 50, 1, "auto", layout="inline")
    index.rows = index.rows.persist()
    k = min(50, max(5, n // 50))
    qs = span_queries(pool, rho, count, k)
    out = method_times(spark, data, qs, k, max(k, n // 2), rows, index)
    # more hits than there are tables: buckets are tested and nothing is verified
    t1, _ = timed(lambda: I.search_index(index, qs, k, min_hits=index.tables + 1))
    index.rows.unpersist()
    data.unpersist()
    return spark.createDataFrame([(d, rho, m, t / count, t1 / count if m == "cascade" else None, max(0.0, t - t1) / count if m == "cascade" else None, r, s) for m, t, r, s in out], "d long, rho long, method string, seconds double, t1_s double, t2_s double, recall double, selectivity double")


def wide_spans(spark, sf, d: int = 4094, rho: int = 127, count: int = 2, k: int = 10):
    """Row sketch against the exact scan for very wide vectors."""
    # a fifth of the documents, so that a small table still has more texts than a span needs
    with stored(features.documents(spark, sf, d, sparse=True).select("id", "vec"), "wide") as rows:
        pool, data = pool_and_rest(rows, every=5)
        rho = min(rho, len(np.unique(pool, axis=0)) - 2)
        n = data.count()
        out = method_times(spark, data, span_queries(pool, rho, count, k), k, max(k, n // 10), 40)
    return spark.createDataFrame([(d, rho, *x) for x in out], "d long, rho long, method string, seconds double, recall double, selectivity double")


def online(spark, data, label: str, d: int, count: int = 100, k: int = 50, methods=("exact", "index", "lazy", "lazy_sketch", "sketch"), tau: float = 0.03, rows: int | None = None, width: float = 2.5, sample: int = 1000):
    """A sequence of queries whose kernels drift as an online learner fits labelled pairs: seconds a query, in rebuilding
    and in all the rest, misses, recall and selectivity of each method.

    Queries come in groups whose matrices fit a pass. ``scan_s`` is the scan's time, which re-projecting costs as well;
    ``charged_s`` is selectivity times that, what the candidates' exact distances cost; ``over_sketch`` compares
    gross times with the sketch's, as measured and as they were at 0.1 and no misses.
    """
    with ExitStack() as held:
        return _online(spark, held, held.enter_context(stored(data, "rows")), label, d, count, k, methods, tau, rows, width, sample)


def _online(spark, held, data, label, d, count, k, methods, tau, rows, width, sample):
    n = data.count()
    k = min(k, max(5, n // 20))
    some = data.orderBy(F.xxhash64("id", F.lit(3))).select("vec", label).limit(sample + count).collect()
    x, y = np.array([r["vec"] for r in some], float), np.array([r[label] for r in some])
    spot = x[: min(count, len(x) // 2)]
    rows = rows or sketch.default_rows(d)
    keep = max(4 * k, n // 20)
    group = max(1, min(len(spot), scan.QUERY_BYTES // (8 * d * d)))
    lazy = {m: B.RebuildSearcher(data, d, 12, 2, width, 6, tau=tau, sketch=sketch.Sketch(rows) if m == "lazy_sketch" else None, keep=keep) for m in methods if m.startswith("lazy")}
    for searcher in lazy.values():
        held.callback(searcher.close)
    if "index" in methods:
        index = I.build_index(data, d, 60, 2, "auto", layout="inline")
        index.rows = held.enter_context(stored(index.rows, "index"))
    gross, hits, seen = dict.fromkeys(methods, 0.0), dict.fromkeys(methods, 0.0), dict.fromkeys(methods, 0)
    kernels = enumerate(zip(loops.pairwise_kernels(x[len(spot) :], y[len(spot) :], len(spot)), spot, strict=True))
    while part := [(i, s, q) for i, (s, q) in itertools.islice(kernels, group)]:
        qs = [R.mahalanobis_query(i, s, q, k) for i, s, q in part]
        true: dict[int, set] = {}
        for method in ("exact", *[m for m in methods if m != "exact"]):
            began, got = time.perf_counter(), []
            if method in lazy:
                for found, answer in lazy[method].search_run(part, k):
                    got += answer.collect()
                    away = time.perf_counter()
                    seen[method] += found.agg(F.sum("n")).first()[0] or 0
                    began += time.perf_counter() - away
            elif method == "index":
                got = I.search_index(index, qs, k, 16).collect()
                away = time.perf_counter()
                seen[method] += I.candidate_count(index, qs, 16)
                began += time.perf_counter() - away
            else:
                got = (scan.search_exact(data, qs, k) if method == "exact" else sketch.search_sketch(data, qs, k, rows, keep)).collect()
                seen[method] += len(qs) * (n if method == "exact" else min(n, keep))
            gross[method] += time.perf_counter() - began
            if method == "exact":
                for r in got:
                    true.setdefault(r["qid"], set()).add(r["id"])
            hits[method] += sum(r["id"] in true[r["qid"]] for r in got)
    m, out = len(spot), []
    scan_s, truth = gross["exact"] / m, m * min(k, n)
    for method in methods:
        log = lazy[method].log if method in lazy else []
        misses, re_s = sum(e["reindexed"] for e in log) / m, sum(e["reindex_s"] for e in log) / m
        net, per_miss = gross[method] / m - re_s, re_s / misses if misses else 0.0
        other = gross.get("sketch", gross["exact"]) / m
        share = seen[method] / (m * n)
        out.append((d, method, m, gross[method] / m, re_s, net, scan_s, share * scan_s, misses, hits[method] / truth, share, gross[method] / m / other, (net + 0.1 * per_miss) / other, net / other, M.break_even(per_miss, net, other) if misses else None))
    return spark.createDataFrame(out, "d long, method string, queries long, gross_s double, reindex_s double, net_s double, scan_s double, charged_s double, miss_ratio double, recall double, selectivity double, over_sketch double, over_sketch_at_01 double, over_sketch_at_0 double, break_even_misses double")


def weighted_sweep(spark, sf, d: int = 62, tables: int = 60, n_probe: int = 4):
    """Selectivity at each target recall, index against cosine-map hashing, binary and uniform weights."""
    data = embeddings(spark, sf, d).persist()
    n = data.count()
    k, delta = (10 if n <= 1000 else 50), B.good_delta(data)
    index = I.build_index(data, d, tables, 1, "auto", layout="inverted")
    index.rows = index.rows.persist()
    out = []
    for kind in ("binary", "uniform"):
        qs = weighted(kind, d, 8, 91)
        truth = scan.search_exact(data, qs, k).persist()
        out += at_targets(I.tables_to_recall(index, qs, truth, n_probe), {"method": "index", "weights": kind})
        found = B.cosine_candidates(data, qs, delta, tables, 1, 0.3, n_probe)
        out += at_targets(I.curve(found, truth, tables, n, len(qs)), {"method": "cosine_map", "weights": kind})
    return spark.createDataFrame(out, "method string, weights string, target double, tables long, selectivity double, ratio double")


def fastest(act, times: int = 3) -> float:
    best = np.inf
    for _ in range(times):
        began = time.perf_counter()
        act()
        best = min(best, time.perf_counter() - began)
    return best


def hash_timing(spark, sf, dims=(32, 64, 128, 256, 512, 1024, 4096), runs: int = 10_000):
    """Microseconds for one hash of one point over hashed document vectors: spectral, dense in blocks (one matrix
    product for all points) and dense one point at a time, as a hash without batches has it. Mean over about ``runs``
    values, a tenth of it beyond 512 dimensions, where a spectrum takes long to draw; the last columns are days to hash
    a billion rows with 360 functions."""
    texts = spark.read.parquet(f"{sf}/documents.parquet").select(F.col("doc_id").alias("id"), "text")
    out = []
    for d in dims:
        # an index's usual number of functions where drawing them is cheap
        own = 360 if d <= H.LIFT_BELOW else 32 if d <= 512 else 2
        some = texts.orderBy("doc_id").limit(max(16, (runs if d <= 512 else runs // 20) // own))
        x = np.array([r["vec"] for r in features.hashed_text(some, d).select("vec").toLocalIterator()], float)
        row = {}
        for kind in ("spectral", "dense"):
            family = H.QuadHash(d, own, 1.0, kind)
            _ = family.parts
            family.raw(x[:8])
            row[kind] = fastest(lambda family=family: family.raw(x)) / len(x) / own * 1e6
        z, points = family.parts[0][0], x[:64]
        row["single"] = fastest(lambda z=z, points=points: [float(p @ z @ p) for p in points]) / len(points) * 1e6
        out.append((d, row["spectral"], row["dense"], row["single"], row["dense"] / row["spectral"], row["single"] / row["spectral"], M.index_days(1e9, 360, row["spectral"]), M.index_days(1e9, 360, row["single"])))
    return spark.createDataFrame(out, "d long, spectral_us double, dense_us double, dense_single_us double, ratio double, ratio_single double, spectral_days double, dense_single_days double")


def scaling(spark, sf, dims=(62, 126, 254, 510, 1022, 2046, 4094), count: int = 3):
    """Exact scan against row sketch by dimension: the ratio's growth."""
    out = []
    for d in dims:
        with wide_rows(spark, d):
            with stored(features.documents(spark, sf, d, sparse=True).select("id", "vec"), "wide") as data:
                n = data.count()
                rng = np.random.default_rng(d)
                qs = [R.TransformQuery(i, rng.standard_normal((d, d)) / np.sqrt(d), rng.standard_normal(d), 10) for i in range(count)]
                rows = method_times(spark, data, qs, 10, max(10, n // 10), sketch.default_rows(d))
        counts = M.operation_counts(n, d, d, sketch.default_rows(d), n // 10, 1, 1, 1.0)
        out.append((d, rows[0][1], rows[1][1], rows[0][1] / rows[1][1], counts["exact"] / counts["sketch"], rows[1][2]))
    return spark.createDataFrame(out, "d long, exact_s double, sketch_s double, ratio double, operations_ratio double, recall double")


def wide_jobs(spark, sf, d: int = 16382, rank: int = 8, each: int = 1, at_once: int = 96 << 20):
    """One low-rank factor for each source, the main directions of all its texts but those that ask, over very wide hashed
    texts; the factor is used as it is, no kernel matrix is formed. Sources come in groups whose bases fit ``at_once``."""
    texts = spark.read.parquet(f"{sf}/documents.parquet").select(F.col("doc_id").alias("id"), "text", "source")
    names = texts.groupBy("source").agg(F.count("*").alias("n")).orderBy("source").collect()
    numbered = spark.createDataFrame([(g, r["source"]) for g, r in enumerate(names)], "g int, name string")
    # a source's texts lie together, so that a task adds up for few sources
    dealt = texts.join(F.broadcast(numbered), F.col("source").eqNullSafe(F.col("name"))).select("g", "id", "text").repartitionByRange("g", "id")
    folder, queries = work_folder(spark, "found"), []
    spark.createDataFrame([], "qid long, id long, dist double, rank int").write.parquet(folder)

    def search():
        if queries:
            scan.search_exact(rows.select("id", "vec"), queries, 5).write.mode("append").parquet(folder)
            queries.clear()

    with stored(features.hashed_text(dealt, d, sparse=True), "wide") as rows:
        counts = [(g, r["n"]) for g, r in enumerate(names) if r["n"] >= each + 2]
        first = F.row_number().over(Window.partitionBy("g").orderBy(F.xxhash64("id"), "id"))
        step = max(1, at_once // basis_bytes(d, rank))
        for at in range(0, len(counts), step):
            own = dict(counts[at : at + step])
            asked: dict[int, list] = {g: [] for g in own}
            for r in rows.where(F.col("g").isin(list(own))).withColumn("place", first).where(F.col("place") <= each).orderBy("g", "place").collect():
                asked[r["g"]].append(features.dense(r["vec"], d))
            points = {g: np.array(x) for g, x in asked.items()}
            for g, (s, vt) in main_directions(rows, own, d, rank, points).items():
                u = (s[:, None] / max(s[0], 1e-300)) * vt
                queries += [R.TransformQuery(each * g + i, u, u @ q, 5) for i, q in enumerate(points[g])]
            if sum(t.m.nbytes for t in queries) >= scan.QUERY_BYTES:
                search()
        search()
    return shown(spark.read.parquet(folder))


def spanning(points, d: int):
    """(id, vec): of each id and Arrow batch at most d + 1 points with the same affine span, so that no id gathers more than that from a batch."""
    import pyarrow as pa

    def run(batches):
        for batch in batches:
            x = np.asarray(batch.column("vec").flatten(), float).reshape(batch.num_rows, d)
            ids, owner = np.unique(batch.column("id").to_numpy(), return_inverse=True)
            if len(x) and np.bincount(owner).max() > d + 1:
                parts = []
                for k in range(len(ids)):
                    own = x[owner == k]
                    if len(own) > d + 1:
                        _, size, vt = np.linalg.svd(own[1:] - own[0], full_matrices=False)
                        own = np.vstack([own[:1], own[0] + vt[size > 1e-9 * max(size.max(), 1e-300)]])
                    parts.append(own)
                ids, x = np.repeat(ids, [len(p) for p in parts]), np.vstack(parts)
            else:
                ids = ids[owner]
            yield pa.RecordBatch.from_arrays([pa.array(ids), pa.ListArray.from_arrays(pa.array(np.arange(0, x.size + 1, d, dtype=np.int32)), pa.array(x.ravel()))], ["id", "vec"])

    return points.select("id", F.col("vec").cast("array<double>").alias("vec")).mapInArrow(run, "id long, vec array<double>")


def principal_subspaces(data, group: str, d: int, rank: int):
    """(obj_id, r, m, q): for each value of a column of few values the subspace through its mean along its ``rank`` main directions."""
    out = []
    for g, (n, mean, cov) in sorted(features.moments_by(data, group, d).items()):
        a = np.linalg.eigh(cov)[1][:, :-rank].T
        if n > rank:
            out.append((g, len(a), a.ravel().tolist(), (a @ mean).tolist()))
    return data.sparkSession.createDataFrame(out, D.OBJECTS)


def conversation_subspaces(spark, sf, d: int = 62):
    """One affine span for each conversation of two different turns and more that doesn't fill the space; returns (obj_id, r, m, q)."""
    import pandas as pd

    turns = spark.read.parquet(f"{sf}/conversations.parquet").select(F.col("conv_id").alias("id"), "turn", "text")
    hashed = features.hashed_text(turns, d)
    flat = spanning(hashed.withColumn("size", F.expr("aggregate(vec, 0D, (s, x) -> s + x * x)")).where("size > 0").select("id", "vec"), d)

    def span(rows: pd.DataFrame) -> pd.DataFrame:
        x = np.unique(np.stack(rows["vec"].to_numpy()).astype(float), axis=0)
        rank = np.linalg.matrix_rank(x[1:] - x[0]) if len(x) > 1 else 0
        if not 0 < rank < d:
            return pd.DataFrame({"obj_id": [], "r": [], "m": [], "q": []})
        _, _, vt = np.linalg.svd(x[1:] - x[0], full_matrices=True)
        a = vt[rank:]
        return pd.DataFrame({"obj_id": [int(rows["id"].iloc[0])], "r": [len(a)], "m": [a.ravel()], "q": [a @ x[0]]})

    return flat.groupBy("id").applyInPandas(span, D.OBJECTS)


def _register():
    u, centers = R.psd_factor(kernels(14, 1, 101)[0]), spots(14, 4, 102)
    um = S.mat(u)

    def classify(spark, sf):
        """Vote of the five nearest under a kernel for every row whose id a hundred divides; ties go to the smaller label."""
        data = embeddings(spark, sf, 14)
        near = scan.search_rows(data, data.where("id % 100 = 0"), u, 5)
        votes = near.join(data.select("id", "label"), "id").groupBy("qid", "label").agg(F.count("*").alias("n"))
        return votes.groupBy("qid").agg(F.max_by(F.col("label").cast("long"), F.struct("n", -F.col("label"))).alias("voted"))

    pairs = lambda pick: f"SELECT a.id AS qid, b.id, b.label, sqrt(list_sum(list_transform(range(1, len(a.y) + 1), lambda i: power(a.y[i] - b.y[i], 2)))) AS d FROM (SELECT * FROM e WHERE {pick}) a JOIN e b ON a.id <> b.id"
    mapped = f"WITH e AS (SELECT id, label, list_transform({um}, lambda r: list_dot_product(r, x)) AS y FROM ({S.emb(14)})) "
    add("w_knn_classify", classify, f"{mapped}SELECT qid, arg_max(label, (n, -label))::BIGINT AS voted FROM (SELECT qid, label, count(*) AS n FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY d, id) AS k FROM ({pairs('id % 100 = 0')})) WHERE k <= 5 GROUP BY qid, label) GROUP BY qid")

    def outliers(spark, sf):
        """The ten rows whose fifth neighbour is farthest, among all rows."""
        data = embeddings(spark, sf, 14)
        near = scan.search_rows(data, data, u, 5)
        return near.where("rank = 5").select(F.col("qid").alias("id"), F.round("dist", 6).alias("score")).orderBy(F.desc("score"), "id").limit(10)

    add("w_outliers", outliers, f"{mapped}SELECT qid AS id, round(d, 6) AS score FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY d, id) AS k FROM ({pairs('true')})) WHERE k = 5 ORDER BY score DESC, id LIMIT 10")

    def cluster(spark, sf):
        """One assign-and-update step of clustering under a kernel."""
        data = embeddings(spark, sf, 14)
        c = F.array(*[V.numbers(u @ x) for x in centers])
        y = V.matvec(F.array(*[V.numbers(r) for r in u]), F.col("vec"))
        own = data.select("id", "vec", y.alias("y")).withColumn("ds", F.transform(c, lambda m: V.squared_l2(m, F.col("y"))))
        own = own.select("vec", (F.array_position("ds", F.array_min("ds")) - 1).alias("cluster"))
        return own.groupBy("cluster").agg(F.count("*").alias("n"), F.round(F.avg(F.col("vec")[0]), 6).alias("c0"), F.round(F.avg(F.col("vec")[13]), 6).alias("c13"))

    cs = S.mat([u @ x for x in centers])
    add("w_cluster_step", cluster, f"SELECT cluster::BIGINT AS cluster, count(*) AS n, round(avg(x[1]), 6) AS c0, round(avg(x[14]), 6) AS c13 FROM (SELECT x, list_position(ds, list_min(ds)) - 1 AS cluster FROM (SELECT x, list_transform({cs}, lambda m: list_sum(list_transform(range(1, len(m) + 1), lambda i: power(list_dot_product({um}[i], x) - m[i], 2)))) AS ds FROM ({S.emb(14)}))) GROUP BY cluster")
    add("w_center", lambda spark, sf: features.centred(embeddings(spark, sf, 6)).select("id", F.round(V.norm(F.col("vec")), 6).alias("norm")), f"SELECT id, round(sqrt(list_sum(list_transform(range(1, 7), lambda i: power(x[i] - m[i], 2)))), 6) AS norm FROM ({S.emb(6)}), (SELECT list(a ORDER BY i) AS m FROM (SELECT i, avg(x[i]) AS a FROM ({S.emb(6)}), (SELECT unnest(range(1, 7)) AS i) GROUP BY i))")

    def line_moments(spark, sf):
        """Correlations of six of the standardised features."""
        n, _, cov = features.moments(features.line30(spark, sf), 30)
        return spark.createDataFrame([(i, j, round(float(cov[i, j]), 6)) for i in range(6) for j in range(6)], "i long, j long, c double")

    f = ["l_quantity", "l_extendedprice", "l_discount", "l_tax", "datediff('day', DATE '1992-01-01', l_shipdate::DATE)", "l_extendedprice * l_discount"]
    add("w_line30", line_moments, " UNION ALL ".join(f"SELECT {i}::BIGINT AS i, {j}::BIGINT AS j, round(corr({f[i]}, {f[j]}), 6) AS c FROM lineitem" for i in range(6) for j in range(6)))

    def nation_kernels(spark, sf):
        """Variances of three features of the lines of each nation's customers, from which its kernel is built."""
        t = lambda n: spark.read.parquet(f"{sf}/{n}.parquet")
        lines = t("lineitem").join(t("orders"), F.col("l_orderkey") == F.col("o_orderkey")).join(t("customer"), F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(t("nation")), F.col("c_nationkey") == F.col("n_nationkey"))
        return lines.groupBy("n_name").agg(F.count("*").alias("n"), F.round(F.var_pop("l_quantity"), 4).alias("vq"), F.round(F.var_pop("l_discount"), 8).alias("vd"), F.round(F.covar_pop("l_quantity", "l_tax"), 6).alias("c"))

    add("w_nation_jobs", nation_kernels, "SELECT n_name, count(*) AS n, round(var_pop(l_quantity), 4) AS vq, round(var_pop(l_discount), 8) AS vd, round(covar_pop(l_quantity, l_tax), 6) AS c FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name")

    def nation_queries(spark, sf, count=100):
        """Queries of 25 jobs, each with the shrunk inverse covariance of its nation's lines as its static kernel, interleaved in the order of events, over one scan."""
        data = features.line30(spark, sf)
        t = lambda n: spark.read.parquet(f"{sf}/{n}.parquet")
        owner = t("orders").join(t("customer"), F.col("o_custkey") == F.col("c_custkey")).select(F.col("o_orderkey").alias("orderkey"), F.col("c_nationkey").alias("job"))
        # 30 x 30 sums for each of 25 jobs
        owned = data.join(owner, "orderkey").select("job", "vec")
        sums = features.moments_by(owned, "job", 30)
        kernel = {j: R.psd_factor(np.linalg.inv(0.9 * cov + 0.1 * np.trace(cov) / 30 * np.eye(30))) for j, (_, _, cov) in sums.items()}
        jobs = sorted(kernel)
        order = [jobs[r["user_id"] % len(jobs)] for r in t("events").orderBy("ts", "event_id").select("user_id").limit(count).collect()] if jobs else []
        spot = np.array([r["vec"] for r in data.orderBy(F.xxhash64("id")).select("vec").limit(len(order)).collect()], float)
        return shown(scan.search_exact(data, [R.TransformQuery(i, kernel[j], kernel[j] @ q, 5) for i, (j, q) in enumerate(zip(order, spot, strict=True))], 5))

    add("w_nation_queries", nation_queries)

    def bounded(run, d):
        """A query of actions only, with batches of vectors bounded in bytes."""

        def inner(spark, sf):
            with wide_rows(spark, d):
                return run(spark, sf)

        return inner

    add("w_wide_jobs", bounded(wide_jobs, 16382))
    wide = lambda spark, sf, d: features.documents(spark, sf, d).select("id", "vec")
    add("w_rho_sweep", lambda spark, sf: rho_sweep(spark, embeddings(spark, sf, 62), 62))
    add("w_rho_sweep_doc126", lambda spark, sf: rho_sweep(spark, wide(spark, sf, 126), 126, (1, 3, 7, 15, 31, 63)))
    add("w_rho_sweep_doc190", lambda spark, sf: rho_sweep(spark, wide(spark, sf, 190), 190, (1, 3, 7, 15, 31, 63)))
    add("w_filter_cascade", lambda spark, sf: filter_and_cascade(spark, embeddings(spark, sf, 62), 62))
    add("w_filter_cascade_doc126", lambda spark, sf: filter_and_cascade(spark, wide(spark, sf, 126), 126))
    add("w_filter_cascade_doc190", lambda spark, sf: filter_and_cascade(spark, wide(spark, sf, 190), 190, 1, rows=20))
    add("w_d4094", bounded(lambda spark, sf: wide_spans(spark, sf, d=4094, rho=127, count=2), 4094))
    add("w_weighted", lambda spark, sf: weighted_sweep(spark, sf))
    add("w_hash_timing", lambda spark, sf: hash_timing(spark, sf))
    add("w_scaling", lambda spark, sf: scaling(spark, sf))

    def projected_days(spark, sf):
        """Days to hash 10^9 rows of 200 and 10^8 of 4096 numbers with 360 functions, at the speed measured here."""
        rows = []
        for d, n in ((200, 1e9), (4096, 1e8)):
            r = hash_timing(spark, sf, (d,), 4000).first()
            rows += [("dense", int(n), d, r["dense_single_us"], M.index_days(n, 360, r["dense_single_us"])), ("spectral", int(n), d, r["spectral_us"], M.index_days(n, 360, r["spectral_us"]))]
        return spark.createDataFrame(rows, "kind string, n_rows long, d long, microseconds double, days double")

    add("w_index_projection", projected_days)
    add("w_line30_online", lambda spark, sf: online(spark, features.line30(spark, sf, False).select("id", "vec", "label"), "label", 30, methods=("exact", "index", "lazy", "sketch")))
    for d in (254, 510, 1022):
        add(f"w_doc{d}", bounded(lambda spark, sf, d=d: online(spark, features.labelled_documents(spark, sf, d).select("id", "vec", "label"), "label", d, tau=0.015, width=5.0, methods=("exact", "lazy", "lazy_sketch", "sketch")), d))

    def sequence(spark, sf):
        """Drift of each learnt kernel from the one before."""
        ks = loops.kernel_sequence(embeddings(spark, sf, 14), "label", 14, 4, 20)
        return spark.createDataFrame([(i, round(B.drift(b, a), 6)) for i, (a, b) in enumerate(zip(ks, ks[1:], strict=False))], "seq long, drift double")

    add("w_kernel_sequence", sequence)

    def conversations(spark, sf):
        """For every benchmark item the conversations whose span it is nearest to."""
        items = features.hashed_text(spark.read.parquet(f"{sf}/benchmark.parquet").select(F.col("item_id").alias("id"), "text"), 62)
        return shown(D.search_dual(conversation_subspaces(spark, sf), {r["id"]: np.array(r["vec"], float) for r in items.toLocalIterator()}, 5))

    add("w_conv_subspaces", conversations)

    def label_duals(spark, sf):
        """For every row whose id a hundred divides the labels whose main subspace it is nearest to."""
        data = embeddings(spark, sf, 62)
        points = {r["id"]: np.array(r["vec"], float) for r in data.where("id % 100 = 0").toLocalIterator()}
        return shown(D.search_dual(principal_subspaces(data, "label", 62, 5), points, 3))

    add("w_label_subspaces", label_duals)

    def source_duals(spark, sf):
        """For every document whose id a hundred divides the sources whose main subspace it is nearest to; sources by number."""
        data = features.documents(spark, sf, 62).withColumn("source", F.expr("try_cast(substr(source, 4) AS long)")).where("source IS NOT NULL")
        points = {r["id"]: np.array(r["vec"], float) for r in data.where("id % 100 = 0").select("id", "vec").toLocalIterator()}
        return shown(D.search_dual(principal_subspaces(data, "source", 62, 3), points, 3))

    add("w_source_subspaces", source_duals)

    def projections(spark, sf):
        """Smallest and largest projections onto the same spans."""
        pool, data = pool_and_rest(embeddings(spark, sf))
        rng, qs = np.random.default_rng(5), []
        for rho in (1, 3, 7):
            s = R.Subspace.through(pool[rng.choice(len(pool), rho + 1, replace=False)])
            qs += [R.subspace_min_proj(2 * rho, s, K), R.subspace_max_proj(2 * rho + 1, s, K)]
        return shown(scan.search_exact(data, qs, K))

    add("w_projections", projections)

    def hyper(spark, sf):
        """Rows nearest to the planes that separate pairs of classes."""
        mean = embeddings(spark, sf).select("label", F.posexplode("vec").alias("i", "v")).groupBy("label", "i").agg(F.avg("v").alias("m")).orderBy("label", "i").collect()
        m: dict[int, list] = {}
        for r in mean:
            m.setdefault(r["label"], []).append(r["m"])
        labels = sorted(m)
        qs = [R.hyperplane_query(i, np.array(m[a]) - np.array(m[b]), K) for i, (a, b) in enumerate((a, b) for a in labels for b in labels if a < b)]
        return shown(scan.search_exact(embeddings(spark, sf), qs, K))

    hyper_sql = f"""WITH e AS ({S.emb(64)}), m AS (SELECT label, list(v ORDER BY i) AS c FROM (SELECT label, i, avg(x[i]) AS v FROM e, (SELECT unnest(range(1, 65)) AS i) GROUP BY label, i) GROUP BY label),
p AS (SELECT row_number() OVER (ORDER BY a.label, b.label) - 1 AS qid, list_transform(range(1, 65), lambda i: a.c[i] - b.c[i]) AS w FROM m a JOIN m b ON a.label < b.label)
{S.best('SELECT qid, id, abs(list_dot_product(w, x)) AS d FROM p, e', K)}"""
    add("w_hyperplanes", hyper, hyper_sql)

    def user_outliers(spark, sf):
        """Every user's three nearest others under the inverse covariance."""
        data = features.user30(spark, sf).persist()
        _, _, cov = features.moments(data, 30)
        u = R.psd_factor(np.linalg.inv(cov + 0.1 * np.trace(cov) / 30 * np.eye(30)))
        return shown(scan.search_rows(data, data, u, 3))

    add("w_user_outliers", user_outliers)

    def taught(spark, sf):
        """The learner's distance to the teacher, step by step; rows are brought to one length first."""
        data = R.normalize(features.line30(spark, sf, False).select("id", F.slice("vec", 1, 6).alias("vec"), "revenue"))
        s = data.agg(F.avg("revenue").alias("m"), F.stddev_pop("revenue").alias("s")).first()
        rows = data.select("id", F.expr("transform(vec, x -> x / 6)").alias("vec"), ((F.col("revenue") - s["m"]) / s["s"]).alias("y"))
        target = np.array([0.2, 3.0, -0.4, 0.0, 0.1, -1.0, 0.1])
        return spark.createDataFrame([(i, round(d, 6)) for i, d in enumerate(teaching.teach(rows, 7, target, 8, 0.3))], "step long, distance double")

    add("teaching_steps", taught)


def catalog():
    if not OUT:
        _register()
    return OUT, SQL
