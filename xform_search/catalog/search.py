"""Queries on reductions, hashes, searches, baselines and measures."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from xform_search.catalog import sqlgen as S
from xform_search.functions import vectors as V
from xform_search.functions.linalg import blocks, fwht, hadamard
from xform_search.operators import baselines as B
from xform_search.operators import dual as D
from xform_search.operators import index as I
from xform_search.operators import metrics as M
from xform_search.operators import qhash as H
from xform_search.operators import scan, sketch, store
from xform_search.plans import planner
from xform_search.plans import reduce as R
from xform_search.sources.features import embeddings
from xform_search.sources.folders import work_folder

K, LONG = 10, 64
LENGTH, TABLES, PER, WIDTH, PROBES = 2.0, 6, 2, 2.0, 6


# ------------------------------------------------------------------ fixtures


def general(d: int = LONG, n: int = 4, r: int = 12, seed: int = 1) -> list[R.TransformQuery]:
    g = S.rng(seed)
    return [R.TransformQuery(i, g.standard_normal((r + i, d)), g.standard_normal(r + i) * 0.5, K) for i in range(n)]


def kernels(d: int = LONG, n: int = 3, seed: int = 2) -> list[np.ndarray]:
    out = []
    g = S.rng(seed)
    for i in range(n):
        a = g.standard_normal((d - 4 * i, d)) / np.sqrt(d)
        out.append(a.T @ a)
    return out


def spots(d: int, n: int, seed: int) -> np.ndarray:
    x = S.rng(seed).standard_normal((n, d))
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def mahalanobis(d: int = LONG, n: int = 3, seed: int = 2) -> list[R.TransformQuery]:
    return [R.mahalanobis_query(i, s, q, K) for i, (s, q) in enumerate(zip(kernels(d, n, seed), spots(d, n, seed + 50), strict=True))]


def weighted(kind: str, d: int = LONG, n: int = 3, seed: int = 3) -> list[R.TransformQuery]:
    g = S.rng(seed)
    draw = (lambda: g.integers(0, 2, d).astype(float)) if kind == "binary" else (lambda: g.uniform(0, 1, d))
    return [R.weighted_query(i, draw(), q, K) for i, q in enumerate(spots(d, n, seed + 50))]


def subspaces(d: int = LONG, rhos=(1, 3, 7, 15), seed: int = 4) -> list[R.Subspace]:
    g = S.rng(seed)
    return [R.Subspace.through(g.standard_normal((rho + 1, d)) / np.sqrt(d)) for rho in rhos]


def shown(found: DataFrame) -> DataFrame:
    return found.select(F.col("qid").cast("long").alias("qid"), F.col("id").cast("long").alias("id"), F.round("dist", 6).alias("dist"), F.col("rank").cast("long").alias("rank"))


def exact_of(queries, d: int = LONG, k=None):
    return lambda spark, sf: shown(scan.search_exact(embeddings(spark, sf, d), queries, k))


def family(kind: str = "spectral", count: int = TABLES * PER, seed: int = 7, width: float = WIDTH) -> H.QuadHash:
    return H.QuadHash(16, count, width, kind, seed)


def index14(spark, sf, layout: str = "inverted", kind: str = "spectral", data=None) -> I.KernelAgnosticIndex:
    return I.build_index(embeddings(spark, sf, 14) if data is None else data, 14, TABLES, PER, WIDTH, kind, layout, True, LENGTH, 7)


def small_queries(n: int = 3) -> list[R.TransformQuery]:
    return general(14, n, 3, 11)


def index_probes(queries, count: int = PROBES, **how):
    """The probes that any index of this shape gives the queries: they don't depend on the data."""
    shape = I.KernelAgnosticIndex(None, None, family(), TABLES, PER, LENGTH, True, "inverted")
    return shape.probes(queries, count, **how)


_BUCKETS = lambda: S.buckets(S.reduced(S.emb(14), LENGTH), family(), PER)


def _candidates_sql(queries, count: int = PROBES) -> str:
    return f"SELECT qid, id, count(*) AS hits, min(tbl) AS first_table FROM ({_BUCKETS()}) JOIN {S.probes(index_probes(queries, count))} USING (tbl, bucket) GROUP BY qid, id"


# ------------------------------------------------------------------ reductions

OUT: dict = {}
SQL: dict[str, str] = {}


def add(name: str, query, sql=None):
    """Registers a query and, where there is one, what gives its SQL."""
    OUT[name] = query
    if sql is not None:
        SQL[name] = sql


def _reductions():
    g, m = general(), mahalanobis()
    add("tnn_exact", exact_of(g), lambda: S.exact(S.emb(LONG), g))
    add("tnn_exact_native", lambda spark, sf: shown(scan.search_native(embeddings(spark, sf, 14), small_queries(1)[0], K)), lambda: S.exact(S.emb(14), small_queries(1)))
    add("mahalanobis_topk", exact_of(m), lambda: S.exact(S.emb(LONG), m))

    def static(spark, sf):
        return shown(scan.search_exact(scan.project_dataset(embeddings(spark, sf), m[0].m), [R.l2_query(0, m[0].q, K)]))

    add("mahalanobis_static_projected", static, lambda: S.exact(S.emb(LONG), m[:1]))
    plain = [R.l2_query(i, q, K) for i, q in enumerate(spots(LONG, 3, 5))]
    add("l2_topk", exact_of(plain), lambda: S.exact(S.emb(LONG), plain))
    for kind in ("binary", "uniform"):
        w = weighted(kind)
        add(f"weighted_l2_topk_{kind}", exact_of(w), lambda w=w: S.exact(S.emb(LONG), w))
    planes = [R.hyperplane_query(i, a, K) for i, a in enumerate(spots(LONG, 5, 6))]
    add("hyperplane_topk", exact_of(planes), lambda: S.exact(S.emb(LONG), planes))
    subs = subspaces()
    rows = [R.subspace_min_dist(i, s, K) for i, s in enumerate(subs)]
    square = [R.subspace_min_dist(i, s, K, "square") for i, s in enumerate(subs)]
    add("subspace_min_dist_rows", exact_of(rows), lambda: S.exact(S.emb(LONG), rows))
    add("subspace_min_dist_square", exact_of(square), lambda: S.exact(S.emb(LONG), square))

    def by_basis(spark, sf):
        """|x - p|^2 less its part along the basis: rho products for each row instead of d - rho."""
        data = embeddings(spark, sf)
        out = None
        for i, s in enumerate(subs):
            gap = F.zip_with("vec", V.numbers(s.p), lambda x, p: x - p)
            along = V.matvec(F.array(*[V.numbers(r) for r in s.basis]), F.col("gap"))
            part = data.select("id", gap.alias("gap")).select(F.lit(i).cast("long").alias("qid"), "id", F.sqrt(F.greatest(V.squared_norm(F.col("gap")) - V.squared_norm(along), F.lit(0.0))).alias("dist"))
            out = part if out is None else out.unionByName(part)
        return shown(scan.topk(out, K))

    add("subspace_min_dist_basis", by_basis, lambda: S.exact(S.emb(LONG), rows))
    low = [R.subspace_min_proj(i, s, K) for i, s in enumerate(subs)]
    add("subspace_min_proj_linear", exact_of(low), lambda: S.exact(S.emb(LONG), [R.subspace_min_proj(i, s, K, "square") for i, s in enumerate(subs)]))

    def geometric(spark, sf):
        """True projections onto the affine spans: the same order, lengths with the offset's own."""
        off = spark.createDataFrame([(i, float(s.b @ s.b)) for i, s in enumerate(subs)], "qid long, off double")
        found = scan.search_exact(embeddings(spark, sf), low)
        return shown(found.join(F.broadcast(off), "qid").withColumn("dist", F.sqrt(F.col("dist") ** 2 + F.col("off"))))

    geo = [R.TransformQuery(i, np.eye(LONG) - s.a.T @ s.a, -s.p, K) for i, s in enumerate(subs)]
    add("subspace_min_proj_geometric", geometric, lambda: S.exact(S.emb(LONG), geo))
    high = [R.subspace_max_proj(i, s, K) for i, s in enumerate(subs)]
    add("subspace_max_proj", exact_of(high), lambda: S.exact(S.emb(LONG), high))
    subs62 = subspaces(62, (1, 3, 7), 14)
    high62 = [R.subspace_max_proj(i, s, K, normalised=False) for i, s in enumerate(subs62)]

    def unnormalised(spark, sf):
        return shown(scan.search_exact(R.normalize(embeddings(spark, sf, 62), 1.5), high62))

    along = lambda s: s.basis
    add(
        "subspace_max_proj_unnormalised",
        unnormalised,
        lambda: S.best(f"SELECT qid, id, sqrt(greatest(2.25 - {S.squared('m', 'x', 'q')}, 0)) AS d FROM ({S.emb(62)}), " + S.asked([R.TransformQuery(i, along(s), np.zeros(len(along(s))), K) for i, s in enumerate(subs62)]), K),
    )
    vec = lambda data: data.select("id", F.transform("vec", lambda x: F.round(x, 6)).alias("vec"))
    flat = lambda data: vec(data).select("id", F.posexplode("vec").alias("i", "v")).select("id", F.col("i").cast("long").alias("i"), "v")
    listed = lambda y, source: f"SELECT id, i, round(y[i + 1], 6) AS v FROM (SELECT id, y, unnest(range(len(y))) AS i FROM (SELECT id, {y} AS y FROM ({source})))"
    add("homogenise", lambda spark, sf: flat(R.homogenize(embeddings(spark, sf, 6))), lambda: listed("list_concat(x, [1e0])", S.emb(6)))
    add("normalise", lambda spark, sf: flat(R.normalize(embeddings(spark, sf, 6))), lambda: listed(f"list_concat(x, [sqrt(greatest((SELECT max(list_dot_product(x, x)) FROM ({S.emb(6)})) - list_dot_product(x, x), 0))])", S.emb(6)))

    def matrix_only(spark, sf):
        data, qs = R.to_matrix_only(embeddings(spark, sf, 62), general(62))
        return shown(scan.search_exact(data, qs))

    add("matrix_only_form_topk", matrix_only, lambda: S.exact(S.emb(62), general(62)))

    def lift_identity(spark, sf):
        """Squared distance of the lifted pair, and what the identity says it is."""
        data, m = embeddings(spark, sf, 6), general(6, 1, 3, 8)[0].m
        f, gq = R.lift_data(F.col("vec")), V.numbers(R.lift_query(m))
        mx = V.squared_norm(V.matvec(F.array(*[V.numbers(r) for r in m]), F.col("vec")))
        return data.select("id", F.round(V.squared_l2(f, gq), 6).alias("lifted"), F.round(V.squared_norm(F.col("vec")) ** 2 + 2 * mx + float(np.square(m.T @ m).sum()), 6).alias("identity"))

    m6 = general(6, 1, 3, 8)[0].m
    value = f"round(power(list_dot_product(x, x), 2) + 2 * {S.squared(S.mat(m6), 'x', S.arr(np.zeros(len(m6))))} + {S.num(np.square(m6.T @ m6).sum())}, 6)"
    add("lift_identity", lift_identity, lambda: f"SELECT id, {value} AS lifted, {value} AS identity FROM ({S.emb(6)})")

    def spans(spark, sf):
        """Orthonormal forms of spans of pool rows, with what is left of their defining equations."""
        pool = embeddings(spark, sf).where("id % 10 = 0").orderBy("id").limit(64).collect()
        x = np.array([r["vec"] for r in pool])
        rows = []
        for i, rho in enumerate((1, 3, 7, 15)):
            pick = np.random.default_rng(i).choice(len(x), rho + 1, replace=False)
            s = R.Subspace.through(x[pick])
            rows.append((i, rho, float(np.abs(s.a @ x[pick].T - s.b[:, None]).max()), float(np.abs(s.a @ s.a.T - np.eye(len(s.a))).max())))
        return spark.createDataFrame([(a, b, round(c, 9), round(e, 9)) for a, b, c, e in rows], "qid long, rho long, residual double, skew double")

    add("affine_spans", spans)


# ------------------------------------------------------------------ duals

HYPER = "SELECT vec_id AS id, list_transform(embedding[1:62], lambda v: v::DOUBLE) AS a, embedding[63]::DOUBLE AS b FROM embeddings"


def planes62(spark, sf) -> DataFrame:
    """One hyperplane for each row: its first 62 coordinates, scaled to length one, and its 63rd as offset."""
    rows = spark.read.parquet(f"{sf}/embeddings.parquet").select(F.col("vec_id").alias("obj_id"), F.slice("embedding", 1, 62).cast("array<double>").alias("m"), F.array(F.element_at("embedding", 63).cast("double")).alias("q"))
    return rows.withColumn("len", V.norm(F.col("m"))).select("obj_id", F.lit(1).alias("r"), F.expr("transform(m, x -> x / len)").alias("m"), "q")


def pairs31(spark, sf) -> DataFrame:
    """A general 2 x 31 matrix and target for each row."""
    rows = spark.read.parquet(f"{sf}/embeddings.parquet")
    return rows.select(F.col("vec_id").alias("obj_id"), F.lit(2).alias("r"), F.slice("embedding", 1, 62).cast("array<double>").alias("m"), F.slice("embedding", 63, 2).cast("array<double>").alias("q"))


_PLANE = "SELECT id, list_transform(a, lambda v: v / sqrt(list_dot_product(a, a))) AS a, b FROM (" + HYPER + ")"
_PAIR = "SELECT vec_id AS id, list_transform(embedding[1:31], lambda v: v::DOUBLE) AS m1, list_transform(embedding[32:62], lambda v: v::DOUBLE) AS m2, embedding[63]::DOUBLE AS q1, embedding[64]::DOUBLE AS q2 FROM embeddings"


def _duals():
    x = {i: q for i, q in enumerate(spots(62, 4, 21))}
    points = lambda p: S.listed("v", [(i, S.arr(q)) for i, q in p.items()], "qid, x")
    for mode, d in (("min_dist", "abs(list_dot_product(a, x) - b)"), ("min_proj", "sqrt(greatest(list_dot_product(x, x) - power(list_dot_product(a, x), 2), 0))"), ("max_proj", "abs(list_dot_product(a, x))")):
        add(f"dual_{mode}", lambda spark, sf, mode=mode: shown(D.search_dual(D.dual_form(planes62(spark, sf), mode, 62), x, K, mode)), lambda d=d: S.best(f"SELECT qid, id, {d} AS d FROM ({_PLANE}), {points(x)}", K))
    y = {i: q for i, q in enumerate(spots(31, 4, 22))}
    pair = "sqrt(power(list_dot_product(m1, x) - q1, 2) + power(list_dot_product(m2, x) - q2, 2))"
    add("dual_general", lambda spark, sf: shown(D.search_dual(pairs31(spark, sf), y, K)), lambda: S.best(f"SELECT qid, id, {pair} AS d FROM ({_PAIR}), {points(y)}", K))

    def matrix_only(spark, sf):
        """After the reduction all matrices have one length; distances gain the filling row's zero."""
        shaped, _ = D.to_dual_matrix_only(pairs31(spark, sf), 31)
        return shown(D.search_dual(shaped, {i: np.concatenate((q, [1.0, 0.0])) for i, q in y.items()}, K))

    add("dual_matrix_only", matrix_only, lambda: S.best(f"SELECT qid, id, {pair} AS d FROM ({_PAIR}), {points(y)}", K))
    # 14 numbers, so that the reduced objects have 16
    z = {i: q for i, q in enumerate(spots(14, 3, 23))}

    def objects14(spark, sf):
        rows = spark.read.parquet(f"{sf}/embeddings.parquet")
        return rows.select(F.col("vec_id").alias("obj_id"), F.lit(2).alias("r"), F.slice("embedding", 1, 28).cast("array<double>").alias("m"), F.slice("embedding", 29, 2).cast("array<double>").alias("q"))

    fam = H.QuadHash(16, 8, 1.5, "spectral", 9)
    bound = 3.0
    obj = "SELECT vec_id AS id, list_transform(embedding[1:14], lambda v: v::DOUBLE) AS m1, list_transform(embedding[15:28], lambda v: v::DOUBLE) AS m2, embedding[29]::DOUBLE AS q1, embedding[30]::DOUBLE AS q2 FROM embeddings"

    def index_sql():
        g = "power(list_dot_product(w1, w1), 2) + power(list_dot_product(w2, w2), 2) + 2 * power(list_dot_product(w1, w2), 2)"
        wide = f"SELECT id, m1, m2, q1, q2, list_concat(m1, [-q1]) AS w1, list_concat(m2, [-q2]) AS w2 FROM ({obj})"
        three = f"SELECT *, list_concat(w1, [0e0]) AS a1, list_concat(w2, [0e0]) AS a2, list_concat(list_transform(range(15), lambda i: 0e0), [power(greatest({S.num(bound * bound)} - ({g}), 0), 0.25)]) AS a3 FROM ({wide})"
        form = lambda a: f"list_dot_product(list_transform(z, lambda r: list_dot_product(r, {a})), {a})"
        code = f"SELECT id, t AS tbl, floor((-({form('a1')} + {form('a2')} + {form('a3')}) + b) / 1.5e0)::BIGINT AS bucket FROM ({three}), {S.functions(fam)}"
        found = {}
        for i, q in z.items():
            found[i] = I.probe_sequence(fam.raw(np.concatenate((q, [1.0, 0.0]))[None, :])[0], fam.offsets, 1.5, 1, 3)
        hit = f"SELECT DISTINCT qid, id FROM ({code}) JOIN {S.probes(found)} USING (tbl, bucket)"
        return S.best(f"SELECT qid, id, {pair} AS d FROM ({hit}) JOIN ({obj}) USING (id) JOIN {points(z)} USING (qid)", K)

    add("dual_index_topk", lambda spark, sf: shown(D.search_dual_index(objects14(spark, sf), z, K, 8, 1, 1.5, 3, "spectral", 9, bound)), index_sql)

    def dual_sketch(spark, sf):
        rows = pairs31(spark, sf)
        return shown(D.search_dual_sketch(rows, D.build_dual_sketch(rows, 31, 3), y, K, 60))

    def sketch_sql():
        s = sketch.Sketch(3).matrix(2) / np.sqrt(3)
        est = "sqrt(" + " + ".join(f"power({S.num(a)} * (list_dot_product(m1, x) - q1) + {S.num(b)} * (list_dot_product(m2, x) - q2), 2)" for a, b in s) + ")"
        alive = f"SELECT qid, id FROM (SELECT qid, id, row_number() OVER (PARTITION BY qid ORDER BY e, id) AS n FROM (SELECT qid, id, {est} AS e FROM ({_PAIR}), {points(y)})) WHERE n <= 60"
        return S.best(f"SELECT qid, id, {pair} AS d FROM ({alive}) JOIN ({_PAIR}) USING (id) JOIN {points(y)} USING (qid)", K)

    add("dual_sketch_topk", dual_sketch, sketch_sql)


# ------------------------------------------------------------------ hashes


def _hashes():
    gauss = H.GaussianHash(LONG, 6, 0.7, 3)

    def codes_of(data, fam):
        return H.hashed(data, fam).select("id", F.posexplode("codes").alias("t", "code")).select("id", F.col("t").cast("long").alias("t"), "code")

    drawn, off = gauss.drawn
    add("gaussian_codes", lambda spark, sf: codes_of(embeddings(spark, sf), gauss), lambda: f"SELECT id, t, floor((list_dot_product(th, x) + b) / 0.7e0)::BIGINT AS code FROM ({S.emb(LONG)}), {S.listed('v', [(t, S.arr(r), S.num(b)) for t, (r, b) in enumerate(zip(drawn, off, strict=True))], 't, th, b')}")
    for kind in ("dense", "symmetric", "spectral", "fastproj", "sampled", "haar"):
        fam = H.QuadHash(16, 4, 0.5, kind, 13, 0.2)
        shaped = lambda spark, sf: R.normalize(R.homogenize(embeddings(spark, sf, 14)), LENGTH)
        add(f"quad_codes_{kind}", lambda spark, sf, fam=fam: codes_of(shaped(spark, sf), fam), lambda fam=fam: S.codes(S.reduced(S.emb(14), LENGTH), fam))

    def transform16(spark, sf):
        x = F.col("vec")
        rows = embeddings(spark, sf, 16)
        h = hadamard(16)
        return rows.select("id", F.posexplode(V.matvec(F.array(*[V.numbers(r) for r in h]), x)).alias("i", "v")).select("id", F.col("i").cast("long").alias("i"), F.round("v", 6).alias("v"))

    add("fwht16", transform16, lambda: f"SELECT id, i, round(list_dot_product(h, x), 6) AS v FROM ({S.emb(16)}), {S.listed('v', [(i, S.arr(r)) for i, r in enumerate(fwht(np.eye(16)).T)], 'i, h')}")
    shape = I.KernelAgnosticIndex(None, None, family(), TABLES, PER, LENGTH, True, "inverted")
    u = R.psd_factor(kernels(14, 1, 101)[0])

    def query_side(spark, sf, how):
        """Raw hash values of the queries that rows whose id a hundred divides ask under one kernel."""

        def run(batches):
            for part, x in blocks(batches, "vec", 14):
                v = np.round(np.array([shape.raw_query(R.TransformQuery(0, u, u @ row, K), **how) for row in x]), 6)
                t = np.tile(np.arange(v.shape[1]), len(v))
                yield pa.RecordBatch.from_arrays([pa.array(np.repeat(part.column("id").to_numpy(), v.shape[1])), pa.array(t), pa.array(v.ravel())], ["qid", "t", "v"])

        return embeddings(spark, sf, 14).where("id % 100 = 0").select("id", "vec").mapInArrow(run, "qid long, t long, v double")

    def query_sql(shifted):
        form = "list_sum(list_transform(m, lambda y: list_dot_product(list_transform(z, lambda r: list_dot_product(r, y)), y)))"
        trace = "list_sum(list_transform(range(1, len(z) + 1), lambda i: z[i][i]))"
        asked = f"SELECT id AS qid, list_transform({S.mat(u)}, lambda r: list_concat(r, [-list_dot_product(r, x), 0e0])) AS m FROM ({S.emb(14)}) WHERE id % 100 = 0"
        # the sums of squares and of fourth order of the singular values
        sums = f"SELECT qid, m, list_sum(list_transform(m, lambda y: list_dot_product(y, y))) AS tr, list_sum(list_transform(m, lambda y: list_sum(list_transform(m, lambda w: power(list_dot_product(y, w), 2))))) AS g FROM ({asked})"
        v, n = S.num(LENGTH * LENGTH), family().d
        scaled = f"SELECT qid, m, tr, sqrt({v} / sqrt(g - tr * tr / {n})) AS c FROM ({sums})" if shifted else f"SELECT qid, m, tr, 1e0 AS c FROM ({sums})"
        s = f"({v} + c * c * tr) / {n}" if shifted else "0e0"
        return f"SELECT qid::BIGINT AS qid, t::BIGINT AS t, round(-c * c * {form} + {s} * {trace}, 6) AS v FROM ({scaled}), {S.functions(family())}"

    add("query_codes", lambda spark, sf: query_side(spark, sf, {"shift": None, "scale": 1.0}), lambda: query_sql(False))
    add("shifted_codes", lambda spark, sf: query_side(spark, sf, {}), lambda: query_sql(True))
    add(
        "norm_parts",
        lambda spark, sf: H.norm_parts(embeddings(spark, sf, 30), 4).groupBy(F.col("part").cast("long").alias("part")).agg(F.count("*").alias("n"), F.round(F.max("length"), 6).alias("longest")),
        lambda: f"""WITH e AS (SELECT id, sqrt(list_dot_product(x, x)) AS l FROM ({S.emb(30)})), c AS (SELECT quantile_cont(l, [0.25, 0.5, 0.75]) AS e FROM e)
SELECT part::BIGINT AS part, count(*) AS n, round(max(l), 6) AS longest FROM (SELECT l, len(list_filter(c.e, lambda v: l > v)) AS part FROM e, c) GROUP BY part""",
    )

    def law(spark, sf):
        """Moments of the hash value over draws, for a dense and a one-hot point of length one."""
        x = np.array(embeddings(spark, sf, 64).orderBy("id").limit(1).collect()[0]["vec"])
        rows = [(kind, name, *(round(v, 3) for v in H.law_statistics(p, kind, 2000, 5).values())) for kind in ("spectral", "symmetric", "haar") for name, p in (("dense", x), ("one-hot", np.eye(64)[3]))]
        return spark.createDataFrame(rows, "kind string, point string, mean double, variance double, kurtosis double, distance double")

    add("hash_law_stats", law)


# ------------------------------------------------------------------ searches


def _searches():
    qs = small_queries()
    add("index_buckets", lambda spark, sf: I.buckets(index14(spark, sf)).select(F.col("tbl").cast("long").alias("tbl"), "bucket", "id"), _BUCKETS)

    def cands(count):
        return lambda spark, sf: I.candidates(index14(spark, sf), qs, count).select("qid", "id", "hits", F.col("first_table").cast("long").alias("first_table"))

    for name, count in (("index_candidates", 1), ("multiprobe_candidates", PROBES)):
        add(name, cands(count), lambda count=count: f"SELECT qid::BIGINT AS qid, id, hits, first_table::BIGINT AS first_table FROM ({_candidates_sql(qs, count)})")
    pairs = lambda: f"SELECT qid, id FROM ({_candidates_sql(qs)})"
    add("index_topk", lambda spark, sf: shown(I.search_index(index14(spark, sf), qs, K, PROBES)), lambda: S.within(pairs(), S.emb(14), qs, K))
    add("index_topk_inline", lambda spark, sf: shown(I.search_index(index14(spark, sf, "inline"), qs, K, PROBES)), lambda: S.within(pairs(), S.emb(14), qs, K))

    def cascade(spark, sf):
        return shown(I.search_cascade(index14(spark, sf, "inline"), qs, K, sketch.Sketch(2), 40, PROBES))

    def sketched(queries, rows):
        s = sketch.Sketch(rows)
        return [s.query(t) for t in queries]

    def cascade_sql():
        est = f"SELECT p.qid, p.id, sqrt({S.squared('m', 'x', 'q')}) AS e FROM ({pairs()}) p JOIN ({S.emb(14)}) USING (id) JOIN {S.asked(sketched(qs, 2))} a USING (qid)"
        alive = f"SELECT qid, id FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY e, id) AS n FROM ({est})) WHERE n <= 40"
        return S.within(alive, S.emb(14), qs, K)

    add("cascade_topk", cascade, cascade_sql)

    def truth(spark, sf):
        return scan.search_exact(embeddings(spark, sf, 14), qs, K)

    def to_recall(spark, sf):
        got = I.tables_to_recall(index14(spark, sf), qs, truth(spark, sf), PROBES)
        return got.select("tables", F.round("recall", 6).alias("recall"), F.round("selectivity", 6).alias("selectivity"))

    add(
        "tables_to_recall",
        to_recall,
        lambda: f"""WITH c AS ({_candidates_sql(qs)}), t AS ({S.exact(S.emb(14), qs, K)}), n AS (SELECT count(*) AS n FROM embeddings), l AS (SELECT unnest(range({TABLES})) AS tbl)
SELECT (tbl + 1)::BIGINT AS tables, round((SELECT count(*) FROM c JOIN t USING (qid, id) WHERE first_table <= tbl) / (SELECT count(*) FROM t), 6) AS recall,
       round((SELECT count(*) FROM c WHERE first_table <= tbl) / (n.n * {len(qs)}), 6) AS selectivity FROM l, n""",
    )
    for method, name in (("collision", "disk_collision_topk"), ("project_tree", "disk_project_topk"), ("projected_range", "disk_range_topk")):
        fam = H.QuadHash(16, 8, 1.0, "spectral", 17)

        def disk_sql(method=method, fam=fam):
            goals = []
            for t in qs:
                m = R.widen_query(R.homogenize_query(t)).matrix
                c = H.balanced_scale(m, LENGTH)
                goals += [(t.qid, j, S.num(v)) for j, v in enumerate(fam.raw_query(m, c, H.best_shift(m, LENGTH, c)))]
            score = {"collision": "list_sort(list(abs(v - g)))[4]", "project_tree": "min(abs(v - g))", "projected_range": "sqrt(sum(power(v - g, 2)))"}[method]
            alive = f"SELECT qid, id FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY e, id) AS n FROM (SELECT qid, id, {score} AS e FROM ({S.raw(S.reduced(S.emb(14), LENGTH), fam)}) JOIN {S.listed('w', goals, 'qid, t, g')} USING (t) GROUP BY qid, id)) WHERE n <= 60"
            return S.within(alive, S.emb(14), qs, K)

        def by_intervals(spark, sf, method=method):
            held = store.write_projections(embeddings(spark, sf, 14), 14, work_folder(spark, "projections"), 8, "spectral", 17, LENGTH, 8)
            return shown(store.search_projections(held, qs, K, method, 60))

        add(name.replace("disk_", "stored_"), by_intervals, disk_sql)
        add(name, lambda spark, sf, method=method: shown(I.disk_search(embeddings(spark, sf, 14), 14, qs, K, method, 8, 60, 0.5, "spectral", 17, LENGTH)), disk_sql)

    def appended(spark, sf):
        data = embeddings(spark, sf, 14)
        index = I.append_index(index14(spark, sf, data=data.where("id % 3 <> 0")), data.where("id % 3 = 0"))
        return I.buckets(index).select(F.col("tbl").cast("long").alias("tbl"), "bucket", "id")

    add("index_append", appended, _BUCKETS)

    def stored(spark, sf):
        """Written, appended to, deleted from and opened again; the lookup reads the probed cells."""
        data, path = embeddings(spark, sf, 14), work_folder(spark, "stored")
        store.write_index(index14(spark, sf, data=data.where("id % 3 <> 0")), path, 4)
        store.append_stored(spark, path, data.where("id % 3 = 0"))
        store.delete_stored(spark, path, data.where("id % 7 = 0"))
        return shown(I.search_index(store.open_index(spark, path), qs, K, PROBES))

    left = f"SELECT * FROM ({S.emb(14)}) WHERE id % 7 <> 0"
    add("stored_index_topk", stored, lambda: S.within(pairs(), left, qs, K))

    def compacted(spark, sf):
        data, path = embeddings(spark, sf, 14), work_folder(spark, "stored")
        store.write_index(index14(spark, sf, data=data), path, 4)
        store.delete_stored(spark, path, data.where("id % 7 = 0"))
        index = store.compact(spark, path, work_folder(spark, "compacted"))
        return I.buckets(index).select(F.col("tbl").cast("long").alias("tbl"), "bucket", "id")

    add("stored_index_compact", compacted, lambda: f"SELECT * FROM ({_BUCKETS()}) WHERE id % 7 <> 0")

    # other families and reductions: probes that don't depend on the data, so the twins can name them
    def variant(kind, homogenized, widened, asked, source, length):
        d = 14 + homogenized + widened
        fam = H.QuadHash(d, TABLES * PER, WIDTH, kind, 7)
        shape = I.KernelAgnosticIndex(None, None, fam, TABLES, PER, length, homogenized, "inverted", widened)
        rows = S.reduced(source, length, homogenized) if widened else f"SELECT id, x AS y FROM ({source})"
        hit = f"SELECT qid, id FROM ({S.buckets(rows, fam, PER)}) JOIN {S.probes(shape.probes(asked, PROBES))} USING (tbl, bucket) GROUP BY qid, id"
        return S.within(hit, source, asked, K)

    add("index_topk_dense", lambda spark, sf: shown(I.search_index(index14(spark, sf, kind="dense"), qs, K, PROBES)), lambda: variant("dense", True, True, qs, S.emb(14), LENGTH))
    planes = [R.hyperplane_query(i, a, K) for i, a in enumerate(spots(14, 4, 61))]

    def plane_index(spark, sf):
        index = I.build_index(embeddings(spark, sf, 14), 14, TABLES, PER, WIDTH, "spectral", "inverted", False, 1.5, 7)
        return shown(I.search_index(index, planes, K, PROBES))

    add("hyperplane_index_topk", plane_index, lambda: variant("spectral", False, True, planes, S.emb(14), 1.5))
    unit = f"SELECT id, list_transform(x, lambda v: v / sqrt(list_dot_product(x, x))) AS x FROM ({S.emb(14)})"

    def elided(spark, sf):
        """Rows of one length and targets of zero: neither coordinate is appended."""
        data = embeddings(spark, sf, 14).withColumn("len", V.norm(F.col("vec"))).select("id", F.expr("transform(vec, x -> x / len)").alias("vec"))
        index = I.build_index(data, 14, TABLES, PER, WIDTH, "spectral", "inverted", False, 1.0, 7, widened=False)
        return shown(I.search_index(index, planes, K, PROBES))

    add("index_topk_elided", elided, lambda: variant("spectral", False, False, planes, unit, 1.0))
    lengths = [1.2, 1.6]

    def parted(spark, sf):
        data = embeddings(spark, sf, 14)
        parts = I.build_parts(data, 14, 2, lengths, tables=TABLES, per_table=PER, width=WIDTH, layout="inverted", seed=7)
        return shown(I.search_parts(parts, data, qs, K, PROBES))

    def parted_sql():
        half = f"(SELECT quantile_cont(sqrt(list_dot_product(x, x)), 0.5) FROM ({S.emb(14)}))"
        hits = []
        for length, test in zip(lengths, ("<=", ">"), strict=True):
            shape = I.KernelAgnosticIndex(None, None, family(), TABLES, PER, length, True, "inverted")
            rows = S.reduced(f"SELECT * FROM ({S.emb(14)}) WHERE sqrt(list_dot_product(x, x)) {test} {half}", length)
            hits.append(f"SELECT qid, id FROM ({S.buckets(rows, family(), PER)}) JOIN {S.probes(shape.probes(qs, PROBES))} USING (tbl, bucket) GROUP BY qid, id")
        return S.within(" UNION ALL ".join(f"SELECT * FROM ({h})" for h in hits), S.emb(14), qs, K)

    add("norm_parts_topk", parted, parted_sql)
    reach = {t.qid: 1.5 + 0.5 * t.qid for t in qs}

    def below(layout):
        return lambda spark, sf: shown(I.search_cascade_below(index14(spark, sf, layout), qs, K, sketch.Sketch(2), bounds=reach, n_probe=PROBES))

    def below_sql():
        est = f"SELECT p.qid, p.id, sqrt({S.squared('m', 'x', 'q')}) AS e FROM ({pairs()}) p JOIN ({S.emb(14)}) USING (id) JOIN {S.asked(sketched(qs, 2))} a USING (qid)"
        return S.within(f"SELECT qid, id FROM ({est}) WHERE e <= 1.5 + 0.5 * qid", S.emb(14), qs, K)

    add("cascade_below_topk", below("inline"), below_sql)
    add("cascade_below_topk_inverted", below("inverted"), below_sql)
    g = general(LONG, 3, 40, 31)

    def alive_sql(rows, keep):
        est = f"SELECT qid, id, sqrt({S.squared('m', 'x', 'q')}) AS e FROM ({S.emb(LONG)}), {S.asked(sketched(g, rows))}"
        return f"SELECT qid, id, e, n FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY e, id) AS n FROM ({est})) WHERE n <= {keep}"

    def survivors(spark, sf):
        got = sketch.scored_survivors(embeddings(spark, sf), g, sketch.Sketch(15), 50)
        return got.select("qid", "id", F.round("estimate", 6).alias("estimate"), F.col("place").cast("long").alias("place"))

    add("sketch_survivors", survivors, lambda: f"SELECT qid::BIGINT AS qid, id, round(e, 6) AS estimate, n AS place FROM ({alive_sql(15, 50)})")
    add("sketch_topk", lambda spark, sf: shown(sketch.search_sketch(embeddings(spark, sf), g, K, 15, 100)), lambda: S.within(f"SELECT qid, id FROM ({alive_sql(15, 100)})", S.emb(LONG), g, K))
    add(
        "sketch_ratio_rule",
        lambda spark, sf: shown(sketch.search_sketch(embeddings(spark, sf), g, K, 15, 100, "ratio", 1.2)),
        lambda: S.within(f"SELECT qid, id FROM (SELECT *, max(CASE WHEN n <= {K} THEN e END) OVER (PARTITION BY qid) AS top FROM ({alive_sql(15, 100)})) WHERE e <= 1.2 * top", S.emb(LONG), g, K),
    )

    def calibrated_sql():
        """The pilot of 4k survivors gives a length; all rows whose estimate stays within its share are scored."""
        factor = S.num(np.sqrt(sketch.chi_square_quantile(0.8, 15) / 15) * (1 + 1e-12))
        reached = f"SELECT qid, max(d) AS far FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY d, id) AS r FROM (SELECT p.qid, p.id, sqrt({S.squared('m', 'x', 'q')}) AS d FROM est p JOIN ({S.emb(LONG)}) USING (id) JOIN {S.asked(g)} a USING (qid) WHERE n <= {4 * K})) WHERE r <= {K} GROUP BY qid"
        return f"WITH est AS ({alive_sql(15, 10**9)}), far AS ({reached}) " + S.within(f"SELECT qid, id FROM est JOIN far USING (qid) WHERE e <= far * {factor}", S.emb(LONG), g, K)

    add("sketch_calibrated", lambda spark, sf: shown(sketch.search_sketch(embeddings(spark, sf), g, K, 15, None, "calibrated")), calibrated_sql)
    # a small table of 64 numbers with 40 rows to a query: the planner takes the calibrated sketch
    add("auto_search", lambda spark, sf: shown(planner.VectorTable.of(embeddings(spark, sf)).search(g, K)), calibrated_sql)
    add("auto_search_exact", lambda spark, sf: shown(planner.VectorTable.of(embeddings(spark, sf, 14)).search(qs, K)), lambda: S.exact(S.emb(14), qs, K))
    mn = [R.TransformQuery(i, s.a, np.zeros(len(s.a)), K) for i, s in enumerate(subspaces())]
    add(
        "snr_profile",
        lambda spark, sf: planner.snr_profile(embeddings(spark, sf), mn).select("qid", F.round("snr", 6).alias("snr")),
        lambda: f"SELECT qid::BIGINT AS qid, round(avg(2 * {S.squared('m', 'x', 'q')} / (power(list_dot_product(x, x), 2) + g)), 6) AS snr FROM ({S.emb(LONG)}), {S.asked(mn)} JOIN {S.listed('w', [(t.qid, S.num(np.square(t.m.T @ t.m).sum())) for t in mn], 'qid, g')} USING (qid) GROUP BY qid",
    )


    by_rho = [(d, rho, R.TransformQuery(100 * d + rho, s.a, np.zeros(len(s.a)), K)) for d in (16, 32, 64) for rho, s in zip((1, 3, 7, 15), subspaces(d, seed=d), strict=True) if rho < d - 1]

    def snr_sweep(spark, sf):
        """Signal to noise by dimension of the rows and of the subspaces: it falls with both."""
        out = None
        for d in (16, 32, 64):
            own = planner.snr_profile(embeddings(spark, sf, d), [t for e, _, t in by_rho if e == d])
            out = own if out is None else out.unionByName(own)
        return out.select(F.expr("qid div 100").alias("d"), (F.col("qid") % 100).alias("rho"), F.round("snr", 6).alias("snr"))

    def snr_sweep_sql():
        parts = []
        for d in (16, 32, 64):
            own = [t for e, _, t in by_rho if e == d]
            parts.append(f"SELECT {d}::BIGINT AS d, (qid % 100)::BIGINT AS rho, round(avg(2 * {S.squared('m', 'x', 'q')} / (power(list_dot_product(x, x), 2) + g)), 6) AS snr FROM ({S.emb(d)}), {S.asked(own)} JOIN {S.listed('w', [(t.qid, S.num(np.square(t.m.T @ t.m).sum())) for t in own], 'qid, g')} USING (qid) GROUP BY qid")
        return " UNION ALL ".join(parts)

    add("snr_by_d_and_rho", snr_sweep, snr_sweep_sql)


# ------------------------------------------------------------------ baselines and measures


def _baselines():
    g = general()
    add("partial_scan_topk", lambda spark, sf: shown(scan.search_partial(embeddings(spark, sf), g, 0.3, K)), lambda: S.exact(f"SELECT * FROM ({S.emb(LONG)}) WHERE (id * 2654435761) % 4294967296 < {int(0.3 * 4294967296)}", g, K))
    ks = kernels(14, 3, 41)
    spot = spots(14, 3, 42)

    def l2_hits(k, u, fam, q, probes, qid):
        drawn, off = fam.drawn
        rows = S.listed("v", [(t, S.arr(r @ u), S.num(b)) for t, (r, b) in enumerate(zip(drawn, off, strict=True))], "t, th, b")
        per = 2 if k else 1
        code = f"SELECT id, t, floor((list_dot_product(th, x) + b) / {S.num(fam.width)})::BIGINT AS code FROM ({S.emb(14)}), {rows}"
        bucket = f"SELECT (t // {per}) AS tbl, sum(code * power({I.MIX}, {per - 1} - t % {per}))::BIGINT AS bucket, id FROM ({code}) GROUP BY id, t // {per}"
        found = {qid: I.probe_sequence(fam.raw((u @ q)[None, :])[0], off, fam.width, per, probes)}
        return f"SELECT DISTINCT qid, id FROM ({bucket}) JOIN {S.probes(found)} USING (tbl, bucket)"

    def rebuilt(spark, sf):
        s = B.RebuildSearcher(embeddings(spark, sf, 14), 14, 6, 2, 1.0, 4, seed=5)
        out = None
        for i, (sigma, q) in enumerate(zip(ks, spot, strict=True)):
            # each search keeps its own index until the rows are read
            part = s.search(i, sigma, q, K)
            out = part if out is None else out.unionByName(part)
        return shown(out)

    def rebuilt_sql():
        parts = []
        for i, (sigma, q) in enumerate(zip(ks, spot, strict=True)):
            u = B.psd_factor(sigma)
            parts.append(l2_hits(1, u, H.GaussianHash(len(u), 12, 1.0, 5), q, 4, i))
        return S.within(" UNION ALL ".join(f"SELECT * FROM ({p})" for p in parts), S.emb(14), [R.mahalanobis_query(i, s, q, K) for i, (s, q) in enumerate(zip(ks, spot, strict=True))], K)

    add("rebuild_topk", rebuilt, rebuilt_sql)
    jobs = {j: s for j, s in enumerate(ks)}
    asked = [(i, i % 3, q) for i, q in enumerate(spots(14, 6, 43))]

    def jobs_sql():
        parts = []
        for i, j, q in asked:
            u = B.psd_factor(jobs[j])
            parts.append(l2_hits(0, u, H.GaussianHash(len(u), 8, 1.0, 42 + j), q, 4, i))
        return S.within(" UNION ALL ".join(f"SELECT * FROM ({p})" for p in parts), S.emb(14), [R.mahalanobis_query(i, jobs[j], q, K) for i, j, q in asked], K)

    add("per_job_topk", lambda spark, sf: shown(B.per_job_search(embeddings(spark, sf, 14), jobs, asked, K)), jobs_sql)
    drifting = [(1 - 0.15 * i) * np.eye(14) + 0.15 * i * ks[0] for i in range(5)]

    def lazy(spark, sf, sk=None):
        s = B.RebuildSearcher(embeddings(spark, sf, 14), 14, 6, 1, 1.0, 4, tau=0.25, sketch=sk, keep=100, seed=5)
        out = None
        for i, sigma in enumerate(drifting):
            part = s.search(i, sigma, spots(14, 5, 44)[i], K)
            out = part if out is None else out.unionByName(part)
        return shown(out), s.log

    def epochs():
        """(query, kernel the index was built for, rebuilt) of the sequence."""
        own, out = None, []
        for sigma in drifting:
            missed = own is None or B.drift(sigma, own) > 0.25
            own = sigma if missed else own
            out.append((sigma, own, missed))
        return out

    lazy_queries = [R.mahalanobis_query(i, sigma, q, K) for i, (sigma, q) in enumerate(zip(drifting, spots(14, 5, 44), strict=True))]

    def lazy_sql(sk=None):
        parts = []
        for i, (q, (_, own, _)) in enumerate(zip(spots(14, 5, 44), epochs(), strict=True)):
            u = R.kernel_factor(own)
            parts.append(l2_hits(0, u, H.GaussianHash(len(u), 6, 1.0, 5), q, 4, i))
        found = " UNION ALL ".join(f"SELECT * FROM ({p})" for p in parts)
        if sk is not None:
            est = f"SELECT p.qid, p.id, sqrt({S.squared('m', 'x', 'q')}) AS e FROM ({found}) p JOIN ({S.emb(14)}) USING (id) JOIN {S.asked([sk.query(t) for t in lazy_queries])} a USING (qid)"
            found = f"SELECT qid, id FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY e, id) AS n FROM ({est})) WHERE n <= 100"
        return S.within(found, S.emb(14), lazy_queries, K)

    add("lazy_rebuild_topk", lambda spark, sf: lazy(spark, sf)[0], lazy_sql)
    add("lazy_sketch_topk", lambda spark, sf: lazy(spark, sf, sketch.Sketch(6))[0], lambda: lazy_sql(sketch.Sketch(6)))

    def misses(spark, sf):
        """Rebuilds of the lazy searcher over the drifting kernels."""
        log = [(e["qid"], e["reindexed"]) for e in lazy(spark, sf)[1]]
        return M.miss_ratio(spark.createDataFrame(log, "qid long, reindexed int")).select("qid", "misses", F.round("ratio", 6).alias("ratio"))

    add("miss_ratio", misses, lambda: f"SELECT qid::BIGINT AS qid, (sum(r) OVER w)::BIGINT AS misses, round(sum(r) OVER w / count(*) OVER w, 6) AS ratio FROM {S.listed('v', [(i, int(m)) for i, (_, _, m) in enumerate(epochs())], 'qid, r')} WINDOW w AS (ORDER BY qid)")
    w = weighted("uniform", 14, 3, 45)

    def cosine_sql():
        fam, delta = H.GaussianHash(28, 8, 1.0, 42), 0.5
        drawn, off = fam.drawn
        rows = S.listed("v", [(t, S.arr(r), S.num(b)) for t, (r, b) in enumerate(zip(drawn, off, strict=True))], "t, th, b")
        y = f"SELECT id, list_concat(list_transform(x, lambda v: cos(v * {delta})), list_transform(x, lambda v: sin(v * {delta}))) AS y FROM ({S.emb(14)})"
        code = f"SELECT id, t AS tbl, floor(list_dot_product(th, y) + b)::BIGINT AS bucket FROM ({y}), {rows}"
        found = {}
        for t in w:
            p = B.cosine_query(t.diag, t.q / t.diag, delta)
            p = p / np.linalg.norm(p) * np.sqrt(14.0)
            found[t.qid] = I.probe_sequence(fam.raw(p[None, :])[0], off, 1.0, 1, 4)
        return S.within(f"SELECT DISTINCT qid, id FROM ({code}) JOIN {S.probes(found)} USING (tbl, bucket)", S.emb(14), w, K)

    add("cosine_map_topk", lambda spark, sf: shown(B.search_cosine_map(embeddings(spark, sf, 14), w, K, 0.5, 8, 1, 1.0, 4)), cosine_sql)


def _measures():
    qs = small_queries()
    truth = lambda spark, sf, k=20: scan.search_exact(embeddings(spark, sf, 14), qs, k)
    found = lambda spark, sf, k=20: I.search_index(index14(spark, sf, "inline"), qs, k, 3)
    t_sql, c_sql = (lambda k: S.exact(S.emb(14), qs, k)), (lambda: _candidates_sql(qs, 3))
    f_sql = lambda k=20: S.within(f"SELECT qid, id FROM ({c_sql()})", S.emb(14), qs, k)
    add(
        "recall_at_k",
        lambda spark, sf: M.recall_at(found(spark, sf, 100), truth(spark, sf, 100), [1, 5, 10, 20, 50, 100]).select("k", F.round("recall", 6).alias("recall")),
        lambda: f"""WITH t AS ({t_sql(100)}), f AS ({f_sql(100)}), m AS (SELECT t.qid, t.rank AS a, f.rank AS b FROM t LEFT JOIN f USING (qid, id))
SELECT k::BIGINT AS k, round(avg(r), 6) AS recall FROM (SELECT k, qid, avg(CASE WHEN b <= k THEN 1.0 ELSE 0.0 END) AS r FROM m, (VALUES (1), (5), (10), (20), (50), (100)) v(k) WHERE a <= k GROUP BY k, qid) GROUP BY k""",
    )
    n = "(SELECT count(*) FROM embeddings)"
    sel_sql = lambda: f"SELECT q.qid, coalesce(c.n, 0) AS verified, coalesce(c.n, 0) / {n} AS s FROM (SELECT unnest(range({len(qs)})) AS qid) q LEFT JOIN (SELECT qid, count(*) AS n FROM ({c_sql()}) GROUP BY qid) c USING (qid)"
    add(
        "selectivity",
        lambda spark, sf: M.selectivity(I.candidates(index14(spark, sf), qs, 3), embeddings(spark, sf, 14).count(), [t.qid for t in qs]).select("qid", "verified", F.round("selectivity", 6).alias("selectivity")),
        lambda: f"SELECT qid::BIGINT AS qid, verified, round(s, 6) AS selectivity FROM ({sel_sql()})",
    )

    def ratio(spark, sf):
        index = index14(spark, sf)
        got = M.evaluate(I.search_index(index, qs, 20, 3), truth(spark, sf), I.candidates(index, qs, 3), index.data.count(), 20)
        return got.select("qid", *[F.round(c, 6).alias(c) for c in ("recall", "selectivity", "ratio")])

    add(
        "selectivity_ratio",
        ratio,
        lambda: f"""WITH t AS ({t_sql(20)}), f AS ({f_sql()}), r AS (SELECT t.qid, avg(CASE WHEN f.id IS NULL THEN 0.0 ELSE 1.0 END) AS recall FROM t LEFT JOIN f USING (qid, id) GROUP BY t.qid)
SELECT r.qid, round(recall, 6) AS recall, round(s, 6) AS selectivity, CASE WHEN recall > 0 THEN round(s / recall, 6) END AS ratio FROM r JOIN ({sel_sql()}) USING (qid)""",
    )
    add(
        "index_size",
        lambda spark, sf: spark.createDataFrame([(layout, index14(spark, sf, layout).rows.count(), index14(spark, sf, layout).size_bytes() // (1 if layout == "inline" else TABLES)) for layout in ("inline", "inverted")], "layout string, n_rows long, bytes long"),
        lambda: f"SELECT 'inline' AS layout, count(*) AS n_rows, (count(*) * {TABLES * 8})::BIGINT AS bytes FROM embeddings UNION ALL SELECT 'inverted', count(*) * {TABLES}, (count(*) * {TABLES} * 16)::BIGINT FROM embeddings",
    )

    def operations(spark, sf):
        n = embeddings(spark, sf).count()
        return spark.createDataFrame([(k, v) for k, v in M.operation_counts(n, 62, 59, 15, 100, 50, 1, 0.5).items()], "step string, operations double")

    wide, log2 = 64, 6
    add(
        "op_counts",
        operations,
        lambda: f"""WITH n AS (SELECT count(*)::DOUBLE AS n FROM embeddings) SELECT step, v AS operations FROM n, LATERAL (VALUES
('exact', n * 59 * 62), ('sketch', 15.0 * 59 * 62 + n * 15 * 62 + 100 * 59 * 62), ('index_query', 50.0 * 59 * {3 * wide * log2 + 4 * wide}), ('index_verify', 0.5 * n * 59 * 62),
('index_build', n * 50 * {3 * wide * log2 + 4 * wide}), ('index_build_naive', n * 50 * 64 * 64)) t(step, v)""",
    )

    def pruning(spark, sf):
        """Rows left after the hash, the sketch and the exact step."""
        index = index14(spark, sf)
        found = I.candidates(index, qs, PROBES).select("qid", "id")
        kept = scan.verify(found, index.data, [sketch.Sketch(2).query(t) for t in qs], 40)
        parts = [(index.data.count() * len(qs), "all"), (found.count(), "hash"), (kept.count(), "sketch"), (min(kept.groupBy("qid").count().agg(F.sum(F.least("count", F.lit(K)))).first()[0] or 0, K * len(qs)), "exact")]
        return spark.createDataFrame([(s, int(c)) for c, s in parts], "stage string, n_rows long")

    add(
        "stage_pruning",
        pruning,
        lambda: f"""WITH c AS (SELECT qid, count(*) AS n FROM ({_candidates_sql(qs)}) GROUP BY qid)
SELECT 'all' AS stage, (SELECT count(*) FROM embeddings) * {len(qs)} AS n_rows UNION ALL SELECT 'hash', (SELECT sum(n) FROM c)::BIGINT UNION ALL SELECT 'sketch', (SELECT sum(least(n, 40)) FROM c)::BIGINT UNION ALL SELECT 'exact', (SELECT sum(least(n, {K})) FROM c)::BIGINT""",
    )


def catalog() -> tuple[dict, dict]:
    if not OUT:
        for part in (_reductions, _duals, _hashes, _searches, _baselines, _measures):
            part()
    return OUT, SQL
