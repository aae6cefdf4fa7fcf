"""Searches against brute force: invariants, partitioning, edge cases."""

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from xform_search.operators import baselines as B
from xform_search.operators import dual as D
from xform_search.operators import index as I
from xform_search.operators import metrics as M
from xform_search.operators import scan, sketch, store
from xform_search.plans import planner
from xform_search.plans import reduce as R


@pytest.fixture(scope="module")
def points():
    x = np.random.default_rng(1).standard_normal((300, 14))
    return x / np.linalg.norm(x, axis=1, keepdims=True)


@pytest.fixture(scope="module")
def data(spark, points):
    return spark.createDataFrame([(i, p.tolist()) for i, p in enumerate(points)], "id long, vec array<double>").repartition(5).persist()


@pytest.fixture(scope="module")
def queries():
    g = np.random.default_rng(2)
    return [R.TransformQuery(i, g.standard_normal((r, 14)), g.standard_normal(r), 7) for i, r in enumerate((1, 5, 14, 20))] + [R.weighted_query(9, g.uniform(0, 1, 14), g.standard_normal(14), 7), R.TransformQuery(10, np.zeros((2, 14)), np.zeros(2), 7)]


def brute(points, t, k):
    d = np.linalg.norm(points @ t.matrix.T - t.q, axis=1)
    return np.lexsort((np.arange(len(d)), np.round(d, 12)))[:k].tolist()


def found(rows):
    out = {}
    for r in rows.orderBy("qid", "rank").collect():
        out.setdefault(r["qid"], []).append(r["id"])
    return out


def test_exact_equals_brute_force_on_any_partitioning(data, points, queries):
    want = {t.qid: brute(points, t, 7) for t in queries}
    for n in (1, 3, 16):
        assert found(scan.search_exact(data.repartition(n), queries, 7)) == want
    assert found(scan.search_native(data, queries[1], 7)) == {1: want[1]}
    assert all(len(v) == 300 for v in found(scan.search_exact(data, queries[:2], 400)).values())
    assert {q: len(v) for q, v in found(scan.search_exact(data, [R.TransformQuery(0, np.eye(14), np.zeros(14), 2), R.TransformQuery(1, np.eye(14), np.ones(14), 5)])).items()} == {0: 2, 1: 5}


def test_queries_in_passes_give_the_same(data, queries, monkeypatch):
    want = found(scan.search_exact(data, queries, 7))
    monkeypatch.setattr(scan.passes, "__defaults__", (800,))
    assert len(list(scan.passes(queries))) > 1
    assert found(scan.search_exact(data, queries, 7)) == want


def test_bad_rows_take_no_part(spark, data, queries):
    bad = spark.createDataFrame([(900, None), (901, [1.0]), (902, [None] + [0.0] * 13)], "id long, vec array<double>")
    both = data.unionByName(bad)
    assert found(scan.search_exact(both, queries, 7)) == found(scan.search_exact(data, queries, 7))
    table = planner.VectorTable.of(both)
    assert (table.d, table.n) == (14, 300) and {r["id"] for r in table.rejected().collect()} == {900, 901, 902}
    assert scan.search_exact(data.limit(0), queries, 7).count() == 0


def test_sketch_is_exact_at_full_budget_and_grows_with_it(data, points, queries):
    dense = [t for t in queries if t.qid in (1, 2, 3)]
    truth = {t.qid: set(brute(points, t, 10)) for t in dense}
    assert {q: set(v) for q, v in found(sketch.search_sketch(data, dense, 10, 4, 300)).items()} == truth
    got = [sum(len(set(v) & truth[q]) for q, v in found(sketch.search_sketch(data, dense, 10, 4, keep)).items()) for keep in (10, 60, 300)]
    assert got == sorted(got) and got[-1] == 30
    sure = found(sketch.search_sketch(data, dense, 10, 8, None, "calibrated", recall=0.95))
    assert sum(len(set(v) & truth[q]) for q, v in sure.items()) >= 25
    assert 10 <= sketch.calibrated_keep(data, dense, sketch.Sketch(8), 10, 0.9) <= 300


def test_merging_in_two_steps_changes_nothing(data, queries, monkeypatch):
    want = found(scan.search_exact(data, queries, 7))
    monkeypatch.setattr(scan, "MERGE_FROM", 2)
    assert found(scan.search_exact(data, queries, 7)) == want


def test_index_layouts_agree_and_more_probes_find_more(data, points, queries):
    qs = queries[1:3]
    a = I.build_index(data, 14, 8, 1, 1.0, layout="inverted")
    b = I.build_index(data, 14, 8, 1, 1.0, layout="inline")
    assert found(I.search_index(a, qs, 5)) == found(I.search_index(b, qs, 5))
    sizes = [I.candidates(a, qs, n).count() for n in (1, 3, 9)]
    assert sizes == sorted(sizes) and sizes[0] < sizes[-1]
    truth = scan.search_exact(data, qs, 10)
    curve = [(r["recall"], r["selectivity"]) for r in I.tables_to_recall(a, qs, truth, 6).orderBy("tables").collect()]
    assert curve == sorted(curve) and len(curve) == 8
    assert 1 <= I.tune_tables(a, qs, truth, 0.5, 6) <= 8
    full = I.search_cascade(b, qs, 5, sketch.Sketch(6), 300)
    assert found(full) == found(I.search_index(b, qs, 5))
    hits = I.candidates(a, qs, 6, min_hits=2).where("hits < 2").count()
    assert hits == 0


def test_index_takes_rows_later(data, spark):
    old, new = data.where("id % 2 = 0"), data.where("id % 2 = 1")
    key = lambda index: {tuple(r) for r in I.buckets(index).collect()}
    whole = I.build_index(data, 14, 4, 2, 1.0, layout="inverted", length=2.0)
    grown = I.append_index(I.build_index(old, 14, 4, 2, 1.0, layout="inverted", length=2.0), new)
    assert key(whole) == key(grown)
    with pytest.raises(ValueError):
        I.append_index(whole, spark.createDataFrame([(1, [9.0] * 14)], "id long, vec array<double>"))


@pytest.mark.parametrize("method", ["collision", "projected_range", "project_tree"])
def test_disk_searches_are_exact_at_full_budget(data, points, queries, method):
    qs = queries[1:3]
    got = found(I.disk_search(data, 14, qs, 5, method, 8, 300))
    assert got == {t.qid: brute(points, t, 5) for t in qs}


def test_duals_against_loops(spark):
    g = np.random.default_rng(4)
    objects = [(j, (m := g.standard_normal((r, 5))), g.standard_normal(r)) for j, r in enumerate([1, 2, 2, 3, 1, 4] * 6)]
    frame = spark.createDataFrame([(j, len(q), m.ravel().tolist(), q.tolist()) for j, m, q in objects], D.OBJECTS)
    x = {k: g.standard_normal(5) for k in range(3)}
    want = {k: [j for _, j in sorted((np.linalg.norm(m @ p - q), j) for j, m, q in objects)[:6]] for k, p in x.items()}
    assert found(D.search_dual(frame, x, 6)) == want
    shaped, bound = D.to_dual_matrix_only(frame, 5)
    for r in shaped.collect():
        m = np.array(r["m"]).reshape(r["r"], 7)
        assert np.isclose(np.linalg.norm(m.T @ m), bound)
    assert found(D.search_dual(shaped, {k: np.append(p, [1.0, 0.0]) for k, p in x.items()}, 6)) == want
    assert found(D.search_dual_sketch(frame, D.build_dual_sketch(frame, 5, 4), x, 6, 36)) == want
    wide = D.search_dual_index(frame, x, 6, 6, 1, 1e6)
    assert found(wide) == want


def test_lazy_rebuilds_only_on_drift(data):
    s = B.RebuildSearcher(data, 14, 4, 1, 1.0, 4, tau=0.3)
    kernel = np.eye(14)
    for i, scale in enumerate((1.0, 1.1, 1.2, 2.0, 2.1)):
        s.search(i, kernel * scale, np.zeros(14), 3).count()
    assert [x["reindexed"] for x in s.log] == [1, 0, 0, 1, 0]
    eager = B.RebuildSearcher(data, 14, 4, 1, 1.0, 4)
    for i, scale in enumerate((1.0, 1.0, 1.1)):
        eager.search(i, kernel * scale, np.zeros(14), 3).count()
    assert [x["reindexed"] for x in eager.log] == [1, 0, 1]
    assert M.break_even(2.0, 0.1, 0.5) == pytest.approx(0.2)


def test_method_choice():
    choose = planner.choose_method
    n = 10**7
    assert [choose(32, n, 32), choose(96, n, 96), choose(4096, n, 4096), choose(96, n, 96, diagonal=True), choose(96, 50_000, 96), choose(96, 1000, 3), choose(512, n, 3)] == ["index", "cascade", "sketch", "index", "sketch", "exact", "exact"]


def test_partial_scan_recall_is_about_its_share(data, queries):
    dense = queries[1:4]
    truth = scan.search_exact(data, dense, 50)
    part = scan.search_partial(data, dense, 0.4, 50)
    recall = truth.join(part, ["qid", "id"], "left_semi").count() / truth.count()
    assert 0.2 < recall < 0.6


def test_a_stored_index_is_opened_pruned_and_grows(spark, data, points, queries, tmp_path):
    qs, path = queries[1:3], f"{tmp_path}/index"
    plain = I.build_index(data, 14, 6, 1, 1.0, layout="inverted", length=2.0)
    index = store.write_index(plain, path)
    assert found(I.search_index(index, qs, 5)) == found(I.search_index(plain, qs, 5))
    plan = I.candidates(store.open_index(spark, path), qs, 2)._jdf.queryExecution().toString()
    assert "PartitionFilters: [cell" in plan and "mapInArrow" not in plan and "MapInArrow" not in plan
    # rows deleted, and others appended without hashing the old ones
    store.delete_stored(spark, path, data.where("id < 100"))
    more = spark.createDataFrame([(900 + i, p.tolist()) for i, p in enumerate(points[:50])], "id long, vec array<double>")
    grown = store.append_stored(spark, path, more)
    ids = {r["id"] for r in I.buckets(grown).select("id").distinct().collect()}
    assert ids == set(range(100, 300)) | set(range(900, 950))
    small = store.compact(spark, path, f"{tmp_path}/smaller")
    key = lambda i: sorted(tuple(r) for r in I.buckets(i).select("tbl", "bucket", "id").collect())
    assert key(small) == key(grown) and found(I.search_index(small, qs, 5)) == found(I.search_index(grown, qs, 5))
    with pytest.raises(Exception, match="already exists"):
        store.write_index(plain, path)


def test_the_planner_searches_stored_indexes(spark, data, points, queries, tmp_path):
    table = planner.VectorTable.of(data)
    dense = [t for t in queries if t.qid in (1, 2)]
    index = store.write_index(I.build_index(data, 14, 8, 1, 50.0, layout="inverted"), f"{tmp_path}/wide")
    want = {t.qid: brute(points, t, 5) for t in dense}
    # buckets so wide that every row is found: both ways are exact then
    assert found(table.search(dense, 5, "index", index=f"{tmp_path}/wide")) == want
    sure = found(table.search(dense, 5, "cascade", recall=0.9999, index=index))
    assert sum(len(set(v) & set(want[q])) for q, v in sure.items()) >= 9
    odd = found(table.search(dense, 5, "index", where="id % 2 = 1", index=index))
    assert all(i % 2 for v in odd.values() for i in v) and {len(v) for v in odd.values()} == {5}
    # hashed once: the second search reads what the first has written
    first = table.search(dense, 5, "index")
    assert table.index(dense) is table.index(dense) and found(first) == found(table.search(dense, 5, "index"))


def test_elided_index_and_norm_parts_find_all_at_full_width(data, points, queries):
    table = planner.VectorTable.of(data)
    assert table.one_length()
    linear = [R.TransformQuery(0, queries[1].m, np.zeros(len(queries[1].q)), 5)]
    index = table.index(linear, width=50.0)
    assert index.family.d == 14 and found(I.search_index(index, linear, 5)) == {0: brute(points, linear[0], 5)}
    parts = I.build_parts(data.selectExpr("id", "transform(vec, x -> x * (1 + id % 5)) AS vec"), 14, 3, tables=4, width=1e4, layout="inverted")
    scaled = points * (1 + np.arange(300) % 5)[:, None]
    assert [p.length for p in parts] == sorted(p.length for p in parts)
    got = found(I.search_parts(parts, data.selectExpr("id", "transform(vec, x -> x * (1 + id % 5)) AS vec"), queries[1:3], 5))
    assert got == {t.qid: brute(scaled, t, 5) for t in queries[1:3]}


def test_thresholds_keep_what_the_cascade_finds(data, queries):
    qs = queries[1:3]
    inline = I.build_index(data, 14, 8, 1, 1.0, layout="inline")
    inverted = I.build_index(data, 14, 8, 1, 1.0, layout="inverted")
    s = sketch.Sketch(6)
    open_ = {t.qid: 1e9 for t in qs}
    want = found(I.search_index(inline, qs, 5))
    assert found(I.search_cascade_below(inline, qs, 5, s, bounds=open_)) == found(I.search_cascade_below(inverted, qs, 5, s, bounds=open_)) == want
    tight = {t.qid: 1.0 for t in qs}
    assert found(I.search_cascade_below(inline, qs, 5, s, bounds=tight)) == found(I.search_cascade_below(inverted, qs, 5, s, bounds=tight))


def test_lifted_points_give_the_spectral_values():
    from xform_search.operators import qhash as H

    x = np.random.default_rng(3).standard_normal((70, 24))
    family = H.QuadHash(24, 40)
    assert family.lifts and not H.QuadHash(24, 8).lifts
    out = np.empty((70, 40))
    family._spectral_into(np.pad(x, [(0, 0), (0, 8)]), out)
    assert np.allclose(family.raw(x), out)


@pytest.mark.parametrize("d, count", [(24, 40), (24, 8), (140, 9)])
def test_many_queries_hash_by_their_gram_matrices(d, count, monkeypatch):
    from xform_search.operators import qhash as H

    g = np.random.default_rng(4)
    family, ms = H.QuadHash(d, count), [g.standard_normal((r, d)) for r in (d - 2, d - 7, d, 3, d, d + 5)]
    scales, shifts = g.uniform(0.5, 2, 6).tolist(), g.uniform(-1, 1, 6).tolist()
    want = [family.raw_query(*of) for of in zip(ms, scales, shifts, strict=True)]
    monkeypatch.setattr(H.QuadHash, "raw", lambda self, x: pytest.fail("rows of a query's matrix were hashed one by one"))
    monkeypatch.setattr(H, "LIFT_BYTES", 64 * 3 * 8 * (d * (d + 1) // 2))
    assert np.allclose(family.raw_queries(ms, scales, shifts), want, rtol=1e-9, atol=1e-8)


def test_curves_of_many_groups_in_one_scan(spark, data):
    g = np.random.default_rng(6)
    groups = [[R.TransformQuery(i, g.standard_normal((r, 14)), g.standard_normal(r), 7) for i in range(n)] for r, n in ((13, 70), (5, 3), (1, 1))]
    truth = [scan.search_exact(data, own, 7) for own in groups]
    for per_table in (1, 3):
        index = I.build_index(data, 14, 12, per_table, "auto", layout="inline")
        truths = []
        for t in truth:
            truths.append({})
            for r in t.collect():
                truths[-1].setdefault(r["qid"], []).append(r["id"])
        got = I.recall_curves(index, groups, truths, 4)
        for own, t, rows in zip(groups, truth, got, strict=True):
            want = [(r["tables"], r["recall"], r["selectivity"]) for r in I.tables_to_recall(index, own, t, 4).orderBy("tables").collect()]
            assert np.allclose(rows, want, rtol=1e-12)


def test_every_row_against_all_in_blocks(spark, data, points):
    u = np.random.default_rng(8).standard_normal((6, 14))
    y = points @ u.T
    got = found(scan.search_rows(data, data, u, 3, block=64))
    for i in (0, 17, 299):
        d = np.linalg.norm(y - y[i], axis=1)
        d[i] = np.inf
        assert got[i] == np.argsort(d, kind="stable")[:3].tolist()
    assert len(got) == 300 and scan.search_rows(data, data.limit(0), u, 3).count() == 0


@pytest.mark.parametrize("method", ["collision", "projected_range", "project_tree"])
def test_stored_projections_answer_like_a_scan_and_read_ranges(data, queries, tmp_path, method):
    qs = queries[1:3]
    held = store.write_projections(data, 14, f"{tmp_path}/{method}", 8, seed=5, length=2.0, ranges=8)
    for budget in (20, 300):
        assert found(store.search_projections(held, qs, 5, method, budget)) == found(I.disk_search(data, 14, qs, 5, method, 8, budget, seed=5, length=2.0))
    near, read = store.near_values(held, held.goals(qs), dict.fromkeys((1, 2), 1e-6), range(8))
    assert 0 < read <= 2 * 8 * 2 < 8 * 8 and "PartitionFilters: [range" in near._jdf.queryExecution().toString()


def test_a_task_keeps_no_vectors_of_survivors(spark, monkeypatch):
    from xform_search.operators import scan, sketch
    from xform_search.plans import reduce as R

    g = np.random.default_rng(3)
    x = g.standard_normal((400, 12))
    data = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "id long, vec array<double>")
    qs = [R.TransformQuery(i, g.standard_normal((5, 12)), g.standard_normal(5), 5) for i in range(3)]
    carried, made = [], scan.Best.__init__

    def noted(self, queries, keep, carried_=0):
        carried.append(carried_)
        made(self, queries, keep, carried_)

    monkeypatch.setattr(scan.Best, "__init__", noted)
    monkeypatch.setattr(sketch, "shipped", lambda spark, value, size: lambda: value)
    run = {}
    monkeypatch.setattr(type(data), "mapInArrow", lambda self, f, ddl: run.update(f=f) or spark.createDataFrame([], ddl))
    sketch.scored_survivors(data, qs, sketch.Sketch(4), 60)
    batches = [pa.RecordBatch.from_arrays([pa.array(range(a, a + 100)), pa.array(x[a : a + 100].tolist())], ["id", "vec"]) for a in range(0, 400, 100)]
    got = [r for b in run["f"](batches) for r in b.to_pylist()]
    assert carried == [1] and len(got) == 180
    for r in got:
        t = qs[r["qid"]]
        assert abs(r["dist"] - np.linalg.norm(t.matrix @ x[r["id"]] - t.q)) < 1e-9
    for t in qs:
        short = sketch.Sketch(4).query(t)
        by = sorted(range(400), key=lambda i: (np.linalg.norm(short.m @ x[i] - short.q), i))[:60]
        assert {r["id"] for r in got if r["qid"] == t.qid} == set(by)


def test_hashed_texts_come_in_bounded_batches(spark, monkeypatch):
    from xform_search.sources import features

    rows = spark.createDataFrame([(i, f"w{i} x{i % 7} y") for i in range(50)], "id long, text string").coalesce(1)
    want = {r["id"]: r["vec"] for r in features.hashed_text(rows, 64).collect()}
    monkeypatch.setattr(features, "HASHED_BYTES", 64 * 8 * 6)
    run, kept = {}, type(rows).mapInArrow
    monkeypatch.setattr(type(rows), "mapInArrow", lambda self, f, ddl: run.update(f=f, slots=self) or kept(self, f, ddl))
    assert {r["id"]: r["vec"] for r in features.hashed_text(rows, 64).collect()} == want
    sizes = [b.num_rows for b in run["f"](run["slots"].toArrow().to_batches())]
    assert max(sizes) == 6 and sum(sizes) == 50


def test_any_number_of_survivors_in_two_scans(spark, data, queries, monkeypatch):
    sk, keeps, made = sketch.Sketch(4), [], scan.Best.__init__
    monkeypatch.setattr(sketch, "HELD", 30)
    few = scan.vectors(scan.usable(data.where("id < 40"), 14))
    for keep in (31, 120, 299, 1000):
        want = found(scan.topk(sketch.scored_survivors(data, queries, sk, keep).select("qid", "id", "dist"), 7))
        assert found(sketch.search_sketch(data, queries, 7, 4, keep)) == want
        assert found(sketch.search_kept(few, queries, sk, keep, 7)) == found(scan.topk(sketch.scored_survivors(few, queries, sk, keep).select("qid", "id", "dist"), 7))
    assert sketch.search_kept(few.limit(0), queries, sk, 31, 7).count() == 0

    def noted(self, queries, keep, carried=0):
        keeps.append(max(keep))
        made(self, queries, keep, carried)

    monkeypatch.setattr(scan.Best, "__init__", noted)
    run = []
    monkeypatch.setattr(type(data), "mapInArrow", lambda self, f, ddl: run.append(f) or spark.createDataFrame([], ddl))
    sketch.search_sketch(data, queries, 7, 4, 200)
    assert [len(list(f(iter(())))) for f in run] == [1, 0] and keeps == [7]


def test_a_rebuilt_index_is_searched_in_one_scan(data, points, monkeypatch):
    from xform_search.operators import index

    g = np.random.default_rng(11)
    a = g.standard_normal((14, 14))
    sigma, spots = a @ a.T / 14, g.standard_normal((3, 14)) / 4
    for sk, keep, held in ((None, 0, 1000), (sketch.Sketch(5), 40, 1000), (sketch.Sketch(5), 40, 10)):
        monkeypatch.setattr(index, "HELD", held)
        s = B.RebuildSearcher(data, 14, 6, 2, 1.0, 4, sketch=sk, keep=keep)
        (counts, got), = s.search_run([(i, sigma, q) for i, q in enumerate(spots)], 5)
        assert "Join" not in got._jdf.queryExecution().executedPlan().toString() or held == 10
        pairs = B.l2_candidates(B.l2_buckets(scan.project_dataset(data, s.u), s.family, 2), s.family, 2, {i: s.u @ q for i, q in enumerate(spots)}, 4)
        asked = [R.mahalanobis_query(i, sigma, q, 5) for i, q in enumerate(spots)]
        kept = pairs if sk is None else scan.verify(pairs, data, [sk.query(t) for t in asked], keep)
        assert found(got) == found(scan.verify(kept.select("qid", "id"), data, asked, 5))
        assert counts.agg({"n": "sum"}).first()[0] == pairs.count()


def test_rows_against_all_rows_take_few_passes(spark, monkeypatch):
    g = np.random.default_rng(12)
    x = np.round(g.standard_normal((700, 3)), 1) + 50
    x[30:60] = x[0]
    data, u = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "id long, vec array<double>").repartition(3), g.standard_normal((3, 3))
    passes, one = [], scan.topk
    monkeypatch.setattr(scan, "topk", lambda found, k, by="dist": passes.append(k) or one(found, k, by))
    monkeypatch.setattr(scan, "TILE", 2048)
    got = {}
    for r in scan.search_rows(data, data, u, 4).collect():
        got.setdefault(r["qid"], {})[r["rank"]] = (r["id"], r["dist"])
    assert len(passes) == 2 and len(got) == 700
    y = x @ u.T
    for i in range(700):
        dist = np.linalg.norm(y - y[i], axis=1)
        order = [j for j in np.lexsort((np.arange(700), np.round(dist, 9))) if j != i][:4]
        assert np.allclose([got[i][k][1] for k in (1, 2, 3, 4)], dist[order], atol=1e-9)
    assert [got[40][k][0] for k in (1, 2, 3, 4)] == [0, 30, 31, 32]


def test_zeros_of_triangular_factors_are_not_multiplied():
    g = np.random.default_rng(13)
    x, ms = g.standard_normal((50, 600)), [np.triu(g.standard_normal((600, 600))) for _ in range(3)]
    ms[1][:, 0] = 0
    qs = [R.TransformQuery(i, m, g.standard_normal(len(m)), 5) for i, m in enumerate((*ms, np.zeros((2, 600))))] + [R.weighted_query(9, g.uniform(0, 1, 600), g.standard_normal(600), 5)]
    stack = scan.Stack(qs)
    assert sum(rows.size for _, rows, *_ in stack.pieces) < 0.65 * stack.rows.size
    want = np.stack([((x @ t.matrix.T - t.q) ** 2).sum(axis=1) for t in qs], axis=1)
    assert np.allclose(stack.squared(x), want, rtol=1e-10)
    assert not scan.Stack([R.TransformQuery(0, g.standard_normal((9, 600)), np.zeros(9), 5)]).pieces


def test_bins_far_apart_take_no_memory():
    import tracemalloc

    g = np.random.default_rng(14)
    score = np.exp(g.standard_normal((2000, 100)))
    score[7] = 0
    bins, query = sketch._bins(score), np.tile(np.arange(100), 2000)
    tracemalloc.start()
    held = sketch._Counts()
    for at in range(0, 2000, 100):
        held.add(query[100 * at : 100 * at + 10_000], bins[at : at + 100].ravel())
    q, b, n = held.found()
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 30 << 20
    want = {}
    for j, x in zip(query.tolist(), bins.ravel().tolist(), strict=True):
        want[j, x] = want.get((j, x), 0) + 1
    assert dict(zip(zip(q.tolist(), b.tolist(), strict=True), n.tolist(), strict=True)) == want


def test_online_queries_leave_nothing_in_the_executors_heap(spark, points, monkeypatch):
    from xform_search.catalog import workloads
    from xform_search.sources import folders

    dropped, kept = [], []
    monkeypatch.setattr(type(spark.range(1)), "persist", lambda self, *a: kept.append(self) or self)
    monkeypatch.setattr(folders, "drop", lambda spark, path, drop=folders.drop: dropped.append(path) or drop(spark, path))
    rows = spark.createDataFrame([(i, v.tolist(), i % 2) for i, v in enumerate(points)], "id long, vec array<double>, label int")
    got = {r["method"]: r for r in workloads.online(spark, rows, "label", 14, count=6, k=5, methods=("exact", "index", "lazy", "sketch")).collect()}
    assert got["exact"]["recall"] == 1.0 and got["exact"]["queries"] == 6 and len(got) == 4
    assert not kept and len(dropped) >= 2


def test_sparse_texts_give_the_same_as_dense_ones(spark, monkeypatch):
    from xform_search.sources import features

    d, g = 64, np.random.default_rng(15)
    texts = [" ".join(f"w{j}" for j in g.integers(0, 300, g.integers(0, 90))) for _ in range(120)]
    rows = spark.createDataFrame([*enumerate(texts), (120, None), (121, "")], "id long, text string").repartition(3)
    monkeypatch.setattr(features, "HASHED_WORDS", 100)
    wide, narrow = features.hashed_text(rows, d), features.hashed_text(rows, d, sparse=True)
    want = {r["id"]: np.array(r["vec"]) for r in wide.collect()}
    got = {r["id"]: features.dense(r["vec"], d) for r in narrow.collect()}
    assert len(got) == 122 and all((got[i] == want[i]).all() for i in want)
    qs = [R.TransformQuery(i, g.standard_normal((9, d)), g.standard_normal(9), 5) for i in range(3)]
    assert found(scan.search_exact(narrow, qs)) == found(scan.search_exact(wide, qs))
    monkeypatch.setattr(sketch, "HELD", 10)
    for keep in (7, 40):
        assert found(sketch.search_sketch(narrow, qs, 5, 4, keep)) == found(sketch.search_sketch(wide, qs, 5, 4, keep))


@pytest.mark.parametrize("run", ["w_d4094", "w_scaling"])
def test_wide_texts_are_kept_by_their_words(spark, monkeypatch, run):
    from xform_search.catalog import workloads

    seen, kept, made = [], [], workloads.method_times
    monkeypatch.setattr(type(spark.range(1)), "persist", lambda self, *a: kept.append(self) or self)
    monkeypatch.setattr(workloads, "method_times", lambda spark, data, *a: seen.append(scan.sparse(data)) or made(spark, data, *a))
    sf = "/root/testdata/sf0.001"
    got = (workloads.wide_spans(spark, sf, 254, 15, 1) if run == "w_d4094" else workloads.scaling(spark, sf, (62, 126), 1)).collect()
    assert seen == [True] * len(seen) and len(got) == 2 and not kept


def test_factors_of_wide_jobs_come_from_all_texts_of_all_sources(spark, tmp_path):
    from xform_search.catalog import workloads
    from xform_search.sources import features

    g, d = np.random.default_rng(16), 128
    rows = [(i, " ".join(f"w{j}" for j in g.integers(0, 400, g.integers(1, 60))), "ab"[i % 2]) for i in range(160)]
    rows += [(500 + i, f"w{i} w{i % 3} and", None) for i in range(6)] + [(600, "alone", "c"), (700, "w1 w1", "d"), (701, "w1 w1", "d"), (702, "w1 w1", "d")]
    rows += [(800 + i, f"w{i} w{i + 7} x{i % 2}", "e") for i in range(3)]
    spark.createDataFrame(rows, "doc_id long, text string, source string").repartition(5).write.parquet(f"{tmp_path}/documents.parquet")
    texts = spark.read.parquet(f"{tmp_path}/documents.parquet").select(F.col("doc_id").alias("id"), "text", "source", F.xxhash64("doc_id").alias("h"))
    docs = features.hashed_text(texts, d).collect()
    x = {r["id"]: np.array(r["vec"], float) for r in docs}
    want = {}
    for j, name in enumerate((None, "a", "b", "c", "d", "e")):
        own = np.array([x[r["id"]] for r in sorted((r for r in docs if r["source"] == name), key=lambda r: r["h"])])
        if len(own) >= 3:
            _, s, vt = np.linalg.svd(own[1:] - own[1:].mean(axis=0), full_matrices=False)
            u = (s[:8, None] / s[0] if s[0] > 1e-9 else np.zeros((len(s), 1))) * vt[:8]
            want[j] = np.sort([np.linalg.norm(u @ (v - own[0])) for v in x.values()])[:5]
    for at_once in (1, 128 << 20):
        got = {}
        for r in workloads.wide_jobs(spark, str(tmp_path), d, at_once=at_once).orderBy("qid", "rank").collect():
            got.setdefault(r["qid"], []).append(r["dist"])
        assert got.keys() == want.keys() and all(np.allclose(got[j], want[j], atol=2e-6) for j in want)
