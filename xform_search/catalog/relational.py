"""The relational surface around the searches, each query with its DuckDB twin."""

from __future__ import annotations

import itertools
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from xform_search.catalog import sqlgen as S
from xform_search.catalog.search import K, general, kernels, shown, small_queries, spots
from xform_search.functions import vectors as V
from xform_search.operators import scan
from xform_search.plans import reduce as R
from xform_search.sources import features, vecbin
from xform_search.sources.features import embeddings
from xform_search.sources.folders import work_folder
from xform_search.streaming import loops

OUT: dict = {}
SQL: dict[str, str] = {}
#: Rows of a few columns that may be sent to every task.
SENT_ROWS = 500_000


def add(name, query, sql=None):
    OUT[name] = query
    if sql is not None:
        SQL[name] = sql


def both(name: str, text: str, duck: str | None = None):
    """One SQL text for both engines; tables as {name}."""
    import re

    tables = sorted(set(re.findall(r"\{(\w+)\}", text)))

    def run(spark, sf):
        return spark.sql(text, **{t: spark.read.parquet(f"{sf}/{t}.parquet") for t in tables})

    plain = duck or text
    for t in tables:
        plain = plain.replace("{" + t + "}", t)
    add(name, run, plain)


def table(spark, sf, name) -> DataFrame:
    return spark.read.parquet(f"{sf}/{name}.parquet")


def _scans():
    both("scan_parquet_pruned", "SELECT l_orderkey, l_quantity FROM {lineitem} WHERE l_discount >= 0.05 AND l_quantity < 10")
    both("filter_between_in_like", "SELECT p_partkey, p_retailprice FROM {part} WHERE p_size BETWEEN 5 AND 20 AND p_brand IN ('Brand#11', 'Brand#12', 'Brand#23') OR p_name LIKE '%1%'")
    both("filter_null_safe", "SELECT doc_id, lang FROM {documents} WHERE lang IS NOT DISTINCT FROM 'fr' AND text IS NOT NULL")

    def trip(fmt):
        def run(spark, sf):
            folder = work_folder(spark, fmt)
            table(spark, sf, "supplier").write.format(fmt).option("header", "true").save(folder)
            return spark.read.format(fmt).schema(table(spark, sf, "supplier").schema).option("header", "true").load(folder)

        return run

    for fmt in ("csv", "json", "orc"):
        add(f"scan_{fmt}_round_trip", trip(fmt), "SELECT * FROM supplier")

    def blobs(spark, sf):
        """Vectors as hexadecimal text and back, through text files."""
        rows = embeddings(spark, sf, 8)
        text = rows.select(F.concat_ws("\t", "id", F.hex(F.to_json("vec"))).alias("value"))
        folder = work_folder(spark, "text")
        text.write.text(folder)
        cut = F.split("value", "\t")
        back = spark.read.text(folder).select(cut[0].cast("long").alias("id"), F.from_json(F.unhex(cut[1]).cast("string"), "array<double>").alias("vec"))
        return back.select("id", F.round(V.norm(F.col("vec")), 6).alias("norm"))

    add("scan_text_blobs", blobs, f"SELECT id, round(sqrt(list_dot_product(x, x)), 6) AS norm FROM ({S.emb(8)})")

    def binary(spark, sf):
        import os

        folder = work_folder(spark, "vecbin").removeprefix("file://")
        os.makedirs(folder)
        vecbin.register(spark)
        vecbin.write(spark.read.parquet(f"{sf}/embeddings.parquet").select(F.col("vec_id").alias("id"), F.col("embedding").alias("vec")), f"{folder}/v.bin", 64)
        got = spark.read.format("vecbin").option("path", f"{folder}/v.bin").option("rows", "100").load()
        return got.select("id", F.round(V.total(F.col("vec").cast("array<double>")), 5).alias("total"))

    add("scan_vecbin", binary, "SELECT row_number() OVER (ORDER BY vec_id) - 1 AS id, round(list_sum(list_transform(embedding, lambda v: v::DOUBLE)), 5) AS total FROM embeddings")
    add("scan_synthetic", lambda spark, sf: features.synthetic(table(spark, sf, "orders").select(F.col("o_orderkey").alias("id")), 8).select("id", F.round(V.norm(F.col("vec")), 6).alias("norm")))

    def bucketed(spark, sf):
        """Written in partitions by label and buckets by id, then joined with itself without a shuffle."""
        import uuid

        name = f"vectors_{uuid.uuid4().hex}"
        folder = work_folder(spark, "bucketed")
        embeddings(spark, sf, 4).write.partitionBy("label").bucketBy(4, "id").sortBy("id").option("path", folder).saveAsTable(name)
        a, b = spark.table(name), spark.table(name)
        return a.alias("a").join(b.alias("b"), "id").groupBy("a.label").agg(F.count("*").alias("n")).select(F.col("label").cast("long").alias("label"), "n")

    add("sink_bucketed_join", bucketed, "SELECT label::BIGINT AS label, count(*) AS n FROM embeddings GROUP BY label")


def _joins():
    text = "SELECT {hint} o_orderpriority, count(*) AS n, round(sum(l_quantity), 6) AS q FROM {{lineitem}} l JOIN {{orders}} o ON l.l_orderkey = o.o_orderkey GROUP BY o_orderpriority"
    for name, hint in (("merge", "MERGE(l, o)"), ("shuffle_hash", "SHUFFLE_HASH(o)")):
        both(f"join_{name}", text.format(hint=f"/*+ {hint} */"), text.format(hint=""))

    def broadcast(spark, sf):
        """Orders counted to be few are sent to every task; more are shuffled, as no driver holds them."""
        orders = table(spark, sf, "orders").select("o_orderkey", "o_orderpriority")
        return spark.sql(text.format(hint=""), lineitem=table(spark, sf, "lineitem"), orders=F.broadcast(orders) if orders.count() <= SENT_ROWS else orders)

    add("join_broadcast", broadcast, text.format(hint="").replace("{lineitem}", "lineitem").replace("{orders}", "orders"))

    def nested(spark, sf):
        """All rows against a handful of queries: the queries are sent, their number is fixed."""
        qs = small_queries()
        asked = spark.createDataFrame([(t.qid, t.m.tolist(), t.q.tolist()) for t in qs], "qid long, m array<array<double>>, q array<double>")
        scored = embeddings(spark, sf, 14).join(F.broadcast(asked), F.lit(True)).select("qid", "id", V.transformed_distance(F.col("m"), F.col("vec"), F.col("q")).alias("dist"))
        return shown(scan.topk(scored, K))

    add("join_nested_loop", nested, lambda: S.exact(S.emb(14), small_queries(), K))

    def ranged(spark, sf):
        """|projection - query's| <= w by equal bins and their neighbours."""
        w, goals = 0.02, [(i, float(v)) for i, v in enumerate(np.linspace(-0.2, 0.2, 9))]
        rows = embeddings(spark, sf, 1).select("id", F.col("vec")[0].alias("p")).withColumn("bin", F.floor(F.col("p") / w))
        asked = spark.createDataFrame(goals, "qid long, g double").select("qid", "g", F.explode(F.expr(f"array(floor(g / {w}) - 1, floor(g / {w}), floor(g / {w}) + 1)")).alias("bin"))
        return rows.join(asked, "bin").where(F.abs(F.col("p") - F.col("g")) <= w).groupBy("qid").agg(F.count("*").alias("n"), F.min("id").alias("first_id"))

    add("join_range", ranged, lambda: f"SELECT qid::BIGINT AS qid, count(*) AS n, min(id) AS first_id FROM ({S.emb(1)}) JOIN {S.listed('v', [(i, S.num(v)) for i, v in enumerate(np.linspace(-0.2, 0.2, 9))], 'qid, g')} ON abs(x[1] - g) <= 0.02 GROUP BY qid")
    both("join_semi", "SELECT c_custkey FROM {customer} c WHERE EXISTS (SELECT 1 FROM {orders} o WHERE o.o_custkey = c.c_custkey AND o.o_totalprice > 100000)")
    both("join_anti", "SELECT c_custkey FROM {customer} c WHERE NOT EXISTS (SELECT 1 FROM {orders} o WHERE o.o_custkey = c.c_custkey AND o.o_totalprice > 250000)")
    both("join_outer", "SELECT d.doc_id, coalesce(l.quality, -1) AS quality, d.lang FROM {documents} d FULL OUTER JOIN {labels} l ON d.doc_id = l.doc_id")

    def asof(spark, sf):
        """The kernel version in force at each query's time."""
        events = table(spark, sf, "events")
        q = events.where("event_type <> 'purchase'").select((F.col("user_id") % 5).alias("job"), "ts", F.col("event_id").alias("qid"))
        v = events.where("event_type = 'purchase'").select((F.col("user_id") % 5).alias("job"), "ts", F.col("event_id").alias("version"))
        return loops.version_at(q, v).select("qid", "version")

    add(
        "join_asof",
        asof,
        "SELECT q.event_id AS qid, v.event_id AS version FROM (SELECT *, user_id % 5 AS job FROM events WHERE event_type <> 'purchase') q ASOF LEFT JOIN (SELECT user_id % 5 AS job, ts, max(event_id) AS event_id FROM events WHERE event_type = 'purchase' GROUP BY ALL) v ON q.job = v.job AND q.ts >= v.ts",
    )
    both("join_interval", "SELECT a.event_id, count(*) AS n FROM {events} a JOIN {events} b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR GROUP BY a.event_id")

    def neighbours(spark, sf):
        """The nearest others, under one kernel, of every row whose id a hundred divides."""
        data = embeddings(spark, sf, 14)
        return shown(scan.search_rows(data, data.where("id % 100 = 0"), R.psd_factor(kernels(14, 1, 61)[0]), 5))

    u14 = lambda: S.mat(R.psd_factor(kernels(14, 1, 61)[0]))
    add(
        "join_knn_self",
        neighbours,
        lambda: S.best(f"SELECT a.id AS qid, b.id, sqrt(list_sum(list_transform({u14()}, lambda r: power(list_dot_product(r, b.x) - list_dot_product(r, a.x), 2)))) AS d FROM (SELECT * FROM ({S.emb(14)}) WHERE id % 100 = 0) a JOIN ({S.emb(14)}) b ON a.id <> b.id", 5),
    )
    both("join_star", "SELECT n_name, r_name, count(*) AS n, round(avg(l_discount), 9) AS d FROM {lineitem} JOIN {orders} ON l_orderkey = o_orderkey JOIN {customer} ON o_custkey = c_custkey JOIN {nation} ON c_nationkey = n_nationkey JOIN {region} ON n_regionkey = r_regionkey GROUP BY n_name, r_name")
    lateral = "SELECT c.c_custkey, t.o_orderkey FROM {{customer}} c, LATERAL (SELECT {} FROM {{orders}} o WHERE o.o_custkey = c.c_custkey ORDER BY o_totalprice DESC, o_orderkey LIMIT 1) t"
    # Spark numbers a customer's orders in their order only if the subquery returns all that it orders by
    both("join_lateral", lateral.format("o_orderkey, o_totalprice"), lateral.format("o_orderkey").replace("{customer}", "customer").replace("{orders}", "orders"))


def _aggregates():
    both("agg_hash", "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue FROM {lineitem} GROUP BY l_returnflag, l_linestatus")
    both("agg_collect", "SELECT label, concat_ws(',', array_sort(collect_list(vec_id))) AS ids FROM {embeddings} GROUP BY label", "SELECT label, array_to_string(list_sort(list(vec_id)), ',') AS ids FROM embeddings GROUP BY label")
    both("agg_distinct", "SELECT count(DISTINCT l_orderkey) AS orders, count(DISTINCT l_partkey) AS parts FROM {lineitem}")
    add("agg_approx_distinct", lambda spark, sf: table(spark, sf, "lineitem").agg(F.approx_count_distinct("l_partkey").alias("parts")))
    grouping = "SELECT event_type, CAST(user_id % 3 AS BIGINT) AS g, count(*) AS n, round(sum(value), 4) AS v FROM {{events}} GROUP BY {}"
    for name, by in (("grouping_sets", "GROUPING SETS ((event_type), (CAST(user_id % 3 AS BIGINT)), ())"), ("rollup", "ROLLUP (event_type, CAST(user_id % 3 AS BIGINT))"), ("cube", "CUBE (event_type, CAST(user_id % 3 AS BIGINT))")):
        both(f"agg_{name}", grouping.format(by))

    def mean_vec(spark, sf):
        return embeddings(spark, sf, 8).select("label", F.posexplode("vec").alias("i", "v")).groupBy(F.col("label").cast("long").alias("label"), F.col("i").cast("long").alias("i")).agg(F.round(F.avg("v"), 6).alias("mean"))

    add("agg_mean_vec", mean_vec, f"SELECT label::BIGINT AS label, i, round(avg(x[i + 1]), 6) AS mean FROM (SELECT label, x, unnest(range(len(x))) AS i FROM ({S.emb(8)})) GROUP BY label, i")

    def covariance(spark, sf):
        n, mean, cov = features.moments(embeddings(spark, sf, 5), 5)
        return spark.createDataFrame([(i, j, round(float(cov[i, j]), 6)) for i in range(5) for j in range(5)], "i long, j long, c double")

    add("agg_covariance", covariance, f"SELECT i, j, round(covar_pop(x[i + 1], x[j + 1]), 6) AS c FROM ({S.emb(5)}), (SELECT unnest(range(5)) AS i), (SELECT unnest(range(5)) AS j) GROUP BY i, j")
    both("agg_max_by", "SELECT o_custkey, max_by(o_orderkey, struct(o_totalprice, o_orderkey)) AS top FROM {orders} GROUP BY o_custkey", "SELECT o_custkey, arg_max(o_orderkey, (o_totalprice, o_orderkey)) AS top FROM orders GROUP BY o_custkey")
    both("agg_percentile", "SELECT l_returnflag, round(percentile(l_extendedprice, 0.5), 6) AS m, round(percentile(l_extendedprice, 0.9), 6) AS h FROM {lineitem} GROUP BY l_returnflag", "SELECT l_returnflag, round(quantile_cont(l_extendedprice, 0.5), 6) AS m, round(quantile_cont(l_extendedprice, 0.9), 6) AS h FROM lineitem GROUP BY l_returnflag")
    both("agg_moments", "SELECT event_type, round(var_samp(value), 4) AS v, round(stddev_pop(value), 5) AS s, round(corr(value, CAST(user_id AS DOUBLE)), 6) AS c, round(regr_slope(value, CAST(user_id AS DOUBLE)), 6) AS b FROM {events} GROUP BY event_type")
    both("agg_pivot", "SELECT * FROM (SELECT l_linestatus, l_returnflag, l_quantity FROM {lineitem}) PIVOT (sum(l_quantity) FOR l_returnflag IN ('A' AS a, 'N' AS n, 'R' AS r))", "SELECT l_linestatus, sum(l_quantity) FILTER (l_returnflag = 'A') AS a, sum(l_quantity) FILTER (l_returnflag = 'N') AS n, sum(l_quantity) FILTER (l_returnflag = 'R') AS r FROM lineitem GROUP BY l_linestatus")
    both("agg_unpivot", "SELECT s_suppkey, stack(2, 'nation', CAST(s_nationkey AS DOUBLE), 'balance', s_acctbal) AS (what, v) FROM {supplier}", "SELECT s_suppkey, 'nation' AS what, s_nationkey::DOUBLE AS v FROM supplier UNION ALL SELECT s_suppkey, 'balance', s_acctbal FROM supplier")

    add("agg_histogram", lambda spark, sf: table(spark, sf, "events").groupBy("event_type").agg(F.histogram_numeric("value", F.lit(8)).alias("h")).select("event_type", F.size("h").cast("long").alias("bins"), F.round(F.aggregate("h", F.lit(0.0), lambda s, b: s + b["y"]), 0).cast("long").alias("n")), "SELECT event_type, 8::BIGINT AS bins, count(*) AS n FROM events GROUP BY event_type")

    def occupancy(spark, sf):
        from xform_search.catalog.search import index14
        from xform_search.operators.index import buckets

        per = buckets(index14(spark, sf)).groupBy("tbl", "bucket").agg(F.count("*").alias("n"))
        return per.groupBy(F.col("tbl").cast("long").alias("tbl")).agg(F.count("*").alias("buckets"), F.max("n").alias("largest"), F.round(F.avg("n"), 6).alias("mean"))

    def occupancy_sql():
        from xform_search.catalog.search import _BUCKETS

        return f"SELECT tbl, count(*) AS buckets, max(n) AS largest, round(avg(n), 6) AS mean FROM (SELECT tbl, bucket, count(*) AS n FROM ({_BUCKETS()}) GROUP BY tbl, bucket) GROUP BY tbl"

    add("agg_occupancy", occupancy, occupancy_sql)


def _windows():
    w = "OVER (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey)"
    both("win_rank", f"SELECT o_orderkey, CAST(row_number() {w} AS BIGINT) AS rn, CAST(rank() {w} AS BIGINT) AS rk, CAST(ntile(4) {w} AS BIGINT) AS nt, round(percent_rank() {w}, 9) AS pr, round(cume_dist() {w}, 9) AS cd FROM {{orders}}")
    both("win_lag", f"SELECT o_orderkey, lag(o_orderkey) {w} AS before, lead(o_orderkey) {w} AS after FROM {{orders}}")
    both("win_running", f"SELECT o_orderkey, round(sum(o_totalprice) {w[:-1]} ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), 2) AS total FROM {{orders}}")
    both("win_range", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 HOUR PRECEDING AND CURRENT ROW) AS n FROM {events}")
    both("win_nth", f"SELECT o_orderkey, nth_value(o_orderkey, 3) {w[:-1]} ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS third, first_value(o_orderkey) {w} AS first FROM {{orders}}")
    both("sort_limit", "SELECT o_orderkey, o_totalprice FROM {orders} ORDER BY o_totalprice DESC, o_orderkey LIMIT 100")
    both("sort_offset", "SELECT o_orderkey FROM {orders} ORDER BY o_totalprice, o_orderkey LIMIT 50 OFFSET 50")
    a, b = "SELECT l_partkey AS k FROM {lineitem} WHERE l_quantity > 45", "SELECT l_partkey AS k FROM {lineitem} WHERE l_discount > 0.08"
    for name, op in (("union", "UNION"), ("union_all", "UNION ALL"), ("intersect", "INTERSECT"), ("intersect_all", "INTERSECT ALL"), ("except", "EXCEPT"), ("except_all", "EXCEPT ALL")):
        both(f"set_{name}", f"({a}) {op} ({b})")


def _functions():
    both("fn_string", "SELECT doc_id, length(text) AS n, lower(substring(text, 1, 20)) AS head, md5(text) AS h, levenshtein(lang, source) AS e, replace(source, 'src', 's') AS s FROM {documents}")
    both("fn_date", "SELECT o_orderkey, CAST(year(o_orderdate) AS BIGINT) AS y, CAST(month(o_orderdate) AS BIGINT) AS m, CAST(datediff(o_orderdate, DATE '1992-01-01') AS BIGINT) AS d, CAST(CAST(date_trunc('month', o_orderdate) AS DATE) AS STRING) AS t FROM {orders}", "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, datediff('day', DATE '1992-01-01', o_orderdate::DATE) AS d, CAST(CAST(date_trunc('month', o_orderdate) AS DATE) AS VARCHAR) AS t FROM orders")
    both("fn_math", "SELECT l_orderkey, l_linenumber, l_partkey, round(sqrt(l_quantity) + ln(l_extendedprice) + cos(l_discount) + power(l_tax, 2) + exp(l_discount), 9) AS v, CAST(floor(l_extendedprice / 7) AS BIGINT) AS f, CAST(sign(l_discount - 0.05) AS BIGINT) AS s FROM {lineitem}")

    def arrays(spark, sf):
        x = F.col("vec")
        return embeddings(spark, sf, 8).select("id", F.round(F.array_max(x), 6).alias("hi"), F.size(F.filter(x, lambda v: v > 0)).cast("long").alias("above"), F.round(F.element_at(F.sort_array(x), 3), 6).alias("third"), F.exists(x, lambda v: v > 0.3).alias("far"), F.round(V.total(F.slice(x, 2, 3)), 6).alias("some"))

    add("fn_array", arrays, f"SELECT id, round(list_max(x), 6) AS hi, len(list_filter(x, lambda v: v > 0)) AS above, round(list_sort(x)[3], 6) AS third, list_max(x) > 0.3 AS far, round(list_sum(x[2:4]), 6) AS some FROM ({S.emb(8)})")

    def maps(spark, sf):
        """Vectors as sparse maps and back."""
        x = F.map_from_arrays(F.sequence(F.lit(0), F.lit(7)), F.col("vec"))
        kept = F.map_filter(x, lambda k, v: F.abs(v) > 0.1)
        return embeddings(spark, sf, 8).select("id", F.explode(F.transform_values(kept, lambda k, v: F.round(v * 2, 6))).alias("i", "v")).select("id", F.col("i").cast("long").alias("i"), "v")

    add("fn_map", maps, f"SELECT id, i, round(x[i + 1] * 2, 6) AS v FROM (SELECT id, x, unnest(range(8)) AS i FROM ({S.emb(8)})) WHERE abs(x[i + 1]) > 0.1")
    both("fn_json", "SELECT event_id, CAST(get_json_object(props, '$.k') AS BIGINT) AS k, from_json(props, 'k BIGINT').k + 1 AS k1, variant_get(parse_json(props), '$.k', 'bigint') AS kv FROM {events}", "SELECT event_id, (props->>'$.k')::BIGINT AS k, (props->>'$.k')::BIGINT + 1 AS k1, (props->>'$.k')::BIGINT AS kv FROM events")

    def vectors(spark, sf):
        V.register(spark)
        a, b = spots(8, 2, 71)
        m = small_m(8)
        rows = embeddings(spark, sf, 8)
        lit = lambda v: "array(" + ",".join(f"{float(x)!r}D" for x in v) + ")"
        return spark.sql(f"SELECT id, round(vec_dot(vec, {lit(a)}), 6) AS d, round(vec_l2(vec, {lit(b)}), 6) AS e, round(vec_cosine(vec, {lit(a)}), 6) AS c, round(vec_transformed(array({','.join(map(lit, m))}), vec, {lit(np.zeros(2))}), 6) AS t FROM {{rows}}", rows=rows)

    def small_m(d):
        return S.rng(72).standard_normal((2, d))

    def vectors_sql():
        a, b = map(S.arr, spots(8, 2, 71))
        return f"SELECT id, round(list_dot_product(x, {a}), 6) AS d, round(list_distance(x, {b}), 6) AS e, round(list_cosine_similarity(x, {a}), 6) AS c, round(sqrt({S.squared(S.mat(small_m(8)), 'x', S.arr(np.zeros(2)))}), 6) AS t FROM ({S.emb(8)})"

    add("fn_vector", vectors, vectors_sql)
    both("fn_html", "SELECT page_id, length(regexp_replace(html, '<[^>]*>', '')) AS n, md5(trim(regexp_replace(regexp_replace(html, '<[^>]*>', ' '), '[ \\\\n\\\\t\\\\r]+', ' '))) AS h FROM {pages}", "SELECT page_id, length(regexp_replace(html, '<[^>]*>', '', 'g')) AS n, md5(trim(regexp_replace(regexp_replace(html, '<[^>]*>', ' ', 'g'), '[ \\n\\t\\r]+', ' ', 'g'), ' ')) AS h FROM pages")

    def filtered(spark, sf):
        from xform_search.plans.planner import VectorTable

        return shown(VectorTable.of(embeddings(spark, sf)).search(general(), K, "exact", where="label IN (1, 3, 5)"))

    add("filter_before_search", filtered, lambda: S.exact(f"SELECT * FROM ({S.emb(64)}) WHERE label IN (1, 3, 5)", general(), K))

    def after(spark, sf):
        """A filter behind the search over-fetches: too few may be left."""
        found = scan.search_exact(embeddings(spark, sf), general(), 100).join(embeddings(spark, sf).select("id", "label"), "id").where("label = 2")
        return shown(scan.topk(found.select("qid", "id", "dist"), K))

    add("filter_after_search", after, lambda: S.best(f"SELECT qid, s.id, dist AS d FROM ({S.exact(S.emb(64), general(), 100)}) s JOIN (SELECT vec_id AS id, label FROM embeddings) USING (id) WHERE label = 2", K))


def _udfs():
    u, q = S.rng(81).standard_normal((3, 8)), S.rng(82).standard_normal(3)
    dist_sql = lambda: f"SELECT id, round(sqrt({S.squared(S.mat(u), 'x', S.arr(q))}), 6) AS dist FROM ({S.emb(8)})"

    def scalar(spark, sf):
        @F.pandas_udf("double")
        def length(vec: pd.Series) -> pd.Series:
            return pd.Series(np.linalg.norm(np.stack(vec.to_numpy()) @ u.T - q, axis=1))

        return embeddings(spark, sf, 8).select("id", F.round(length("vec"), 6).alias("dist"))

    def iterator(spark, sf):
        @F.pandas_udf("double")
        def length(parts: Iterator[pd.Series]) -> Iterator[pd.Series]:
            t = u.T.copy()  # loaded once for each task
            for vec in parts:
                yield pd.Series(np.linalg.norm(np.stack(vec.to_numpy()) @ t - q, axis=1))

        return embeddings(spark, sf, 8).select("id", F.round(length("vec"), 6).alias("dist"))

    add("udf_scalar", scalar, dist_sql)
    add("udf_iterator", iterator, dist_sql)

    def grouped(spark, sf):
        def centre(rows: pd.DataFrame) -> pd.DataFrame:
            x = np.stack(rows["vec"].to_numpy())
            return pd.DataFrame({"label": [int(rows["label"].iloc[0])], "n": [len(x)], "spread": [round(float(np.square(x - x.mean(axis=0)).sum() / len(x)), 6)]})

        return embeddings(spark, sf, 8).groupBy("label").applyInPandas(centre, "label long, n long, spread double")

    add("udf_grouped", grouped, f"SELECT label::BIGINT AS label, max(n) AS n, round(sum(v), 6) AS spread FROM (SELECT label, i, count(*) AS n, var_pop(x[i + 1]) AS v FROM (SELECT label, x, unnest(range(8)) AS i FROM ({S.emb(8)})) GROUP BY label, i) GROUP BY label")

    def cogrouped(spark, sf):
        def score(pairs: pd.DataFrame, rows: pd.DataFrame) -> pd.DataFrame:
            both_ = pairs.merge(rows, on="id")
            d = np.linalg.norm(np.stack(both_["vec"].to_numpy()) @ u.T - q, axis=1) if len(both_) else np.zeros(0)
            return pd.DataFrame({"id": both_["id"], "dist": np.round(d, 6)})

        data = embeddings(spark, sf, 8)
        pairs = data.where("id % 3 = 0").select("id", F.pmod("id", F.lit(16)).alias("salt"))
        return pairs.groupBy("salt").cogroup(data.withColumn("salt", F.pmod("id", F.lit(16))).groupBy("salt")).applyInPandas(score, "id long, dist double")

    add("udf_cogrouped", cogrouped, lambda: f"SELECT * FROM ({dist_sql()}) WHERE id % 3 = 0")

    def aggregate(spark, sf):
        @F.pandas_udf("double")
        def middle(v: pd.Series) -> float:
            return float(v.median())

        return embeddings(spark, sf, 1).groupBy(F.col("label").cast("long").alias("label")).agg(F.round(middle(F.col("vec")[0]), 6).alias("m"))

    add("udf_udaf", aggregate, f"SELECT label::BIGINT AS label, round(median(x[1]), 6) AS m FROM ({S.emb(1)}) GROUP BY label")

    def tabled(spark, sf):
        """A table function that takes a table and a query: each partition's best, then the best of all."""
        from pyspark.sql.functions import udtf

        @udtf(returnType="id long, dist double")
        class Nearest:
            def __init__(self):
                self.rows = []

            def eval(self, k: int, row):
                self.k = k
                self.rows.append((float(np.linalg.norm(u @ np.array(row["vec"]) - q)), row["id"]))
                if len(self.rows) > 4 * k + 1000:
                    self.rows = sorted(self.rows)[:k]

            def terminate(self):
                for d, i in sorted(self.rows)[: self.k] if self.rows else []:
                    yield i, d

        spark.udtf.register("transformed_nn", Nearest)
        embeddings(spark, sf, 8).createOrReplaceTempView("nn_rows")
        found = spark.sql("SELECT 0L AS qid, id, dist FROM transformed_nn(10, TABLE(SELECT id, vec, pmod(id, 8) AS part FROM nn_rows) PARTITION BY part)")
        return shown(scan.topk(found, 10))

    add("udf_udtf", tabled, lambda: S.best(f"SELECT 0 AS qid, id, sqrt({S.squared(S.mat(u), 'x', S.arr(q))}) AS d FROM ({S.emb(8)})", 10))

    def probed(spark, sf):
        """A table function that lists a raw hash value's nearest buckets, called once for each row of a lateral join."""
        from pyspark.sql.functions import udtf

        from xform_search.operators.index import probe_sequence

        @udtf(returnType="place int, bucket long")
        class ProbeBuckets:
            def eval(self, raw: float, width: float, count: int):
                for place, (_, bucket) in enumerate(probe_sequence(np.array([raw]), np.zeros(1), width, 1, count)):
                    yield place, bucket

        spark.udtf.register("probe_buckets", ProbeBuckets)
        embeddings(spark, sf, 1).select("id", F.col("vec")[0].alias("v")).createOrReplaceTempView("probe_rows")
        return spark.sql("SELECT id, CAST(p.place AS BIGINT) AS place, p.bucket FROM probe_rows, LATERAL probe_buckets(v, 0.05D, 3) p")

    near = "CASE WHEN x[1] / 0.05e0 - floor(x[1] / 0.05e0) < 0.5 THEN {} ELSE {} END"
    add("join_lateral_udtf", probed, f"SELECT id, place, floor(x[1] / 0.05e0)::BIGINT + CASE place WHEN 0 THEN 0 WHEN 1 THEN {near.format(-1, 1)} ELSE {near.format(1, -1)} END AS bucket FROM ({S.emb(1)}), (SELECT unnest(range(3)) AS place)")

    def parametrised(spark, sf):
        """The query matrix as a named parameter of SQL."""
        V.register(spark)
        rows = embeddings(spark, sf, 8)
        rows.createOrReplaceTempView("sqlfn_rows")
        return spark.sql("SELECT id, round(vec_transformed(:m, vec, :q), 6) AS dist FROM sqlfn_rows", args={"m": F.array(*[V.numbers(r) for r in u]), "q": V.numbers(q)})

    add("udf_sqlfn", parametrised, dist_sql)


def _streams():
    ev = "events"

    def window_of(build, mode="complete"):
        return lambda spark, sf: loops.run_to_end(build(loops.stream_of(spark, sf, ev)), mode)

    tumbling = lambda s: s.withWatermark("ts", "1 hour").groupBy(F.window("ts", "6 hours"), "event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("v")).select(F.col("window.start").cast("timestamp_ntz").alias("start"), "event_type", "n", "v")
    add("stream_tumbling", window_of(tumbling), "SELECT time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '1970-01-01') AS start, event_type, count(*) AS n, round(sum(value), 4) AS v FROM events GROUP BY 1, 2")
    sliding = lambda s: s.withWatermark("ts", "1 hour").groupBy(F.window("ts", "12 hours", "6 hours")).agg(F.count("*").alias("n")).select(F.col("window.start").cast("timestamp_ntz").alias("start"), "n")
    add("stream_sliding", window_of(sliding), "SELECT start, count(*) AS n FROM (SELECT unnest([time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '1970-01-01'), time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '1970-01-01') - INTERVAL 6 HOUR]) AS start FROM events) GROUP BY start")
    session = lambda s: s.withWatermark("ts", "1 hour").groupBy(F.session_window("ts", "2 hours"), "user_id").agg(F.count("*").alias("n")).select(F.col("session_window.start").cast("timestamp_ntz").alias("start"), "user_id", "n")
    add("stream_session", window_of(session), "SELECT min(ts) AS start, user_id, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 2 HOUR OR lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) IS NULL THEN 1 ELSE 0 END AS fresh FROM events)) GROUP BY user_id, s")

    def query_join(spark, sf):
        """Queries arrive as events; each names a row of the static vectors."""
        static = embeddings(spark, sf, 4).select("id", F.round(V.norm(F.col("vec")), 6).alias("norm"))
        n = static.count()
        arriving = loops.stream_of(spark, sf, ev, ["event_id", "user_id"]).withColumn("id", F.col("user_id") % F.lit(n))
        return loops.run_to_end(arriving.join(static, "id").select("event_id", "id", "norm"))

    add("stream_query_join", query_join, f"SELECT event_id, e.id, round(sqrt(list_dot_product(x, x)), 6) AS norm FROM (SELECT event_id, user_id % (SELECT count(*) FROM embeddings) AS id FROM events) e JOIN ({S.emb(4)}) s USING (id)")

    def append_index(spark, sf):
        """Rows are hashed as they arrive: the same buckets as in one batch."""
        from xform_search.catalog.search import LENGTH, PER, family
        from xform_search.operators.index import KernelAgnosticIndex, coded

        shape = KernelAgnosticIndex(None, None, family(), 6, PER, LENGTH, True, "inverted")
        arriving = loops.stream_of(spark, sf, "embeddings").select(F.col("vec_id").alias("id"), F.slice("embedding", 1, 14).cast("array<double>").alias("vec"))
        rows = coded(R.normalize(R.homogenize(arriving), LENGTH), arriving, shape)
        return loops.run_to_end(rows.select(F.col("tbl").cast("long").alias("tbl"), "bucket", "id"))

    def append_sql():
        from xform_search.catalog.search import _BUCKETS

        return _BUCKETS()

    add("stream_append_index", append_index, append_sql)
    dedupe = lambda s: s.select((F.col("event_id") % 1000).alias("qid"), "ts").withWatermark("ts", "365 days").dropDuplicatesWithinWatermark(["qid"]).select("qid")
    add("stream_dedupe", window_of(dedupe, "append"), "SELECT DISTINCT event_id % 1000 AS qid FROM events")

    def late(spark, sf):
        """Rows a day behind the watermark of an earlier batch are dropped; the rest is counted."""
        rows = table(spark, sf, ev).withColumn("ts", F.col("ts").cast("timestamp"))
        folder = work_folder(spark, "late-in")
        last = rows.agg(F.max("ts")).first()[0]
        cut = F.lit(last) - F.expr("INTERVAL 2 DAYS")
        rows.where(F.col("ts") >= cut).coalesce(1).write.parquet(f"{folder}/a")
        rows.where(F.col("ts") < cut).coalesce(1).write.parquet(f"{folder}/b")
        out = work_folder(spark, "late-out")
        for part in "ab":
            spark.read.parquet(f"{folder}/{part}").coalesce(1).write.mode("append").parquet(f"{folder}/in")
            stream = spark.readStream.schema(rows.schema).parquet(f"{folder}/in").withWatermark("ts", "1 day").groupBy(F.window("ts", "1 hour")).agg(F.count("*").alias("n"))
            stream.select(F.col("window.start").cast("timestamp_ntz").alias("start"), "n").writeStream.format("parquet").option("path", f"{out}/rows").option("checkpointLocation", f"{out}/log").trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema("start timestamp_ntz, n long").parquet(f"{out}/rows").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("kept"))

    add("stream_late", late)

    def interval_join(spark, sf):
        """Queries and the feedback that follows within an hour."""
        q = loops.stream_of(spark, sf, ev, ["event_id", "ts", "user_id", "event_type"]).where("event_type = 'click'").select(F.col("event_id").alias("qid"), F.col("ts").alias("qts"), F.col("user_id").alias("u")).withWatermark("qts", "2 hours")
        f = loops.stream_of(spark, sf, ev, ["event_id", "ts", "user_id", "event_type"]).where("event_type = 'purchase'").select(F.col("event_id").alias("fid"), F.col("ts").alias("fts"), F.col("user_id").alias("v")).withWatermark("fts", "2 hours")
        return loops.run_to_end(q.join(f, F.expr("u = v AND fts >= qts AND fts <= qts + INTERVAL 1 HOUR")).select("qid", "fid"))

    add("stream_interval_join", interval_join, "SELECT q.event_id AS qid, f.event_id AS fid FROM events q JOIN events f ON q.user_id = f.user_id AND f.ts >= q.ts AND f.ts <= q.ts + INTERVAL 1 HOUR WHERE q.event_type = 'click' AND f.event_type = 'purchase'")

    def job_state(spark, sf):
        """Running count and total of each job, kept as state between batches."""
        from pyspark.sql.streaming.state import GroupState

        def step(key, frames, state: GroupState):
            n, total = state.get if state.exists else (0, 0.0)
            for rows in frames:
                n, total = n + len(rows), total + float(rows["value"].sum())
            state.update((n, total))
            yield pd.DataFrame({"job": [key[0]], "n": [n], "total": [round(total, 4)]})

        arriving = loops.stream_of(spark, sf, ev, ["user_id", "value"]).select((F.col("user_id") % 5).alias("job"), "value")
        return loops.last_updates(arriving.groupBy("job").applyInPandasWithState(step, "job long, n long, total double", "n long, total double", "update", "NoTimeout"), "job")

    add("stream_job_state", job_state, "SELECT user_id % 5 AS job, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1")

    def kernel_loop(spark, sf, block=256):
        """Batches of labelled rows arrive; each block of a batch, in the order of ids, updates the kernel, and the version is kept with its drift."""
        data = embeddings(spark, sf, 14).cache()
        state, log = {"sigma": np.eye(14)}, []

        def act(rows, batch):
            arrived = rows.orderBy("id").toLocalIterator()
            while own := list(itertools.islice(arrived, block)):
                qs = [R.mahalanobis_query(i, state["sigma"], np.array(r["vec"]), 5) for i, r in enumerate(own)]
                near = [([], []) for _ in own]
                for f in scan.search_exact(data, qs, 5).join(data, "id").select("qid", "vec", "label").collect():
                    near[f["qid"]][0].append(f["vec"])
                    near[f["qid"]][1].append(f["label"])
                pulled = [(np.array(v).reshape(-1, 14), np.array(y)) for v, y in near]
                fresh = loops.learn(state["sigma"], np.array([r["vec"] for r in own]), np.array([r["label"] for r in own]), pulled, 2.0)
                log.append((len(log), len(own), round(float(np.linalg.norm(fresh - state["sigma"]) / np.linalg.norm(state["sigma"])), 6)))
                state["sigma"] = fresh

        arriving = loops.stream_of(spark, sf, "embeddings").select(F.col("vec_id").alias("id"), F.slice("embedding", 1, 14).cast("array<double>").alias("vec"), "label")
        loops.per_batch(arriving, act)
        return spark.createDataFrame(log, "version long, n_rows long, drift double")

    add("stream_kernel_loop", kernel_loop)


def catalog() -> tuple[dict, dict]:
    if not OUT:
        for part in (_scans, _joins, _aggregates, _windows, _functions, _udfs, _streams):
            part()
    return OUT, SQL


__all__ = ["catalog"]
