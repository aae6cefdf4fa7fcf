"""An index on disk: written once, opened by any later job, appended to, deleted from, compacted.

A folder holds ``about`` (one row: all that makes the hash functions again),
``rows`` (tbl, bucket, id, in folders by ``cell``, a share of a table's
buckets, sorted by bucket), ``points`` (the vectors and their other columns)
and ``gone`` (ids deleted since). A lookup reads the cells of the probed
buckets only; no row is hashed again. Appending adds files; an id that was
deleted may come back only after ``compact``.

Raw hash values can be stored as well, for searches that read intervals of
them instead of buckets: (t, v, id) in folders by projection and by a range of
values. A search widens its intervals until enough rows are found, so it reads
the ranges near the query and gives what a scan of all values would.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from xform_search.operators.index import KernelAgnosticIndex, buckets, fresh_rows, shaped
from xform_search.operators.qhash import QuadHash, balanced_scale, best_shift, hashed
from xform_search.operators.scan import verify
from xform_search.plans.reduce import TransformQuery, homogenize_query, widen_query

#: Cells of each table; deleted ids up to which they are sent to every task.
CELLS, SENT = 16, 500_000
_ABOUT = "d int, count int, width double, kind string, seed long, alpha double, tables int, per_table int, length double, homogenized boolean, widened boolean, cells int"


def _put(rows: DataFrame, points: DataFrame, path: str, cells: int) -> None:
    celled = rows.withColumn("cell", F.col("tbl") * cells + F.pmod("bucket", F.lit(cells)).cast("int"))
    # sorted by bucket, so that a row group's range tells if it can hold a probed one; a cell with very many rows goes to several tasks
    celled.hint("rebalance", "cell").sortWithinPartitions("cell", "bucket").write.mode("append").partitionBy("cell").parquet(f"{path}/rows")
    points.write.mode("append").parquet(f"{path}/points")


def write_index(index: KernelAgnosticIndex, path: str, cells: int = CELLS) -> KernelAgnosticIndex:
    """Stores the index and returns it as stored. The folder must not hold one already."""
    spark, f = index.rows.sparkSession, index.family
    about = (f.d, f.count, f.width, f.kind, f.seed, f.alpha, index.tables, index.per_table, float(index.length), index.homogenized, index.widened, cells)
    spark.createDataFrame([about], _ABOUT).coalesce(1).write.mode("errorifexists").parquet(f"{path}/about")
    _put(buckets(index), index.data, path, cells)
    spark.createDataFrame([], "id long").write.parquet(f"{path}/gone")
    return open_index(spark, path)


def open_index(spark: SparkSession, path: str) -> KernelAgnosticIndex:
    a = spark.read.parquet(f"{path}/about").first()
    family = QuadHash(a["d"], a["count"], a["width"], a["kind"], a["seed"], a["alpha"])
    rows, points, gone = (spark.read.parquet(f"{path}/{part}") for part in ("rows", "points", "gone"))
    deleted = gone.count()
    if deleted:
        gone = F.broadcast(gone.distinct()) if deleted <= SENT else gone.distinct()
        rows, points = rows.join(gone, "id", "left_anti"), points.join(gone, "id", "left_anti")
    return KernelAgnosticIndex(points, rows.select("tbl", "bucket", "id", "cell"), family, a["tables"], a["per_table"], a["length"], a["homogenized"], "inverted", a["widened"], a["cells"])


def append_stored(spark: SparkSession, path: str, new: DataFrame) -> KernelAgnosticIndex:
    """Hashes the new rows only and adds their files."""
    index = open_index(spark, path)
    good, rows = fresh_rows(index, new)
    _put(rows, good, path, index.cells)
    return open_index(spark, path)


def delete_stored(spark: SparkSession, path: str, ids: DataFrame) -> KernelAgnosticIndex:
    """Marks ids as deleted; their rows stay on disk until ``compact``."""
    ids.select(F.col("id").cast("long").alias("id")).write.mode("append").parquet(f"{path}/gone")
    return open_index(spark, path)


def compact(spark: SparkSession, path: str, to: str) -> KernelAgnosticIndex:
    """Writes what is left to a new folder."""
    index = open_index(spark, path)
    plain = replace(index, rows=index.rows.drop("cell"), cells=0)
    return write_index(plain, to, index.cells)


#: Ranges that a projection's values are cut into, and the rows they are cut by.
RANGES, RANGE_ROWS = 32, 2000


@dataclass
class StoredProjections:
    """Raw values on disk: ``rows`` (t, range, v, id), where the ranges of each projection end, and the points."""

    rows: DataFrame
    whole: DataFrame
    points: DataFrame
    family: QuadHash
    edges: np.ndarray
    length: float

    def goals(self, queries: list[TransformQuery]) -> dict[int, np.ndarray]:
        out = {}
        for t in queries:
            m = widen_query(homogenize_query(t)).matrix
            c = balanced_scale(m, self.length)
            out[t.qid] = self.family.raw_query(m, c, best_shift(m, self.length, c))
        return out


def write_projections(data: DataFrame, d: int, path: str, projections: int = 16, kind: str = "spectral", seed: int = 42, length: float | None = None, ranges: int = RANGES) -> StoredProjections:
    """Hashes every row once. The ranges are quantiles of a bounded sample; any choice gives the same answers."""
    spark = data.sparkSession
    good, reduced, v = shaped(data, d, True, True, length)
    family = QuadHash(d + 2, projections, 1.0, kind, seed)
    good.write.parquet(f"{path}/points")
    raw = hashed(reduced, family, "raw")
    some = np.array([r["raw"] for r in hashed(reduced.orderBy(F.xxhash64("id")).limit(RANGE_ROWS), family, "raw").collect()], float).reshape(-1, projections)
    edges = np.quantile(some, np.linspace(0, 1, ranges + 1)[1:-1], axis=0).T if len(some) else np.zeros((projections, ranges - 1))
    table = F.array(*[F.array(*map(F.lit, map(float, e))) for e in edges])
    valued = raw.select("id", "raw", F.posexplode("raw").alias("t", "v"))
    ranged = valued.withColumn("range", F.size(F.filter(F.element_at(table, F.col("t") + 1), lambda e: e < F.col("v"))))
    ranged.select("t", "range", "v", "id").repartition("t", "range").sortWithinPartitions("t", "range", "v").write.partitionBy("t", "range").parquet(f"{path}/values")
    # all values of a row beside its first, for distances in the projections' space
    first = ranged.where("t = 0").select("range", "v", "id", "raw")
    first.repartition("range").sortWithinPartitions("range", "v").write.partitionBy("range").parquet(f"{path}/whole")
    return StoredProjections(spark.read.parquet(f"{path}/values"), spark.read.parquet(f"{path}/whole"), spark.read.parquet(f"{path}/points"), family, edges, v)


def near_values(held: StoredProjections, goals: dict[int, np.ndarray], reach: dict[int, float], projections: range) -> tuple[DataFrame, int]:
    """(qid, t, v, id, gap) of the stored values within each query's reach of its own, and how many ranges are read; only these."""
    spark, wanted, places = held.points.sparkSession, [], set()
    for qid, goal in goals.items():
        for t in projections:
            low, high = float(goal[t]) - reach[qid], float(goal[t]) + reach[qid]
            a, b = int(np.searchsorted(held.edges[t], low, "left")), int(np.searchsorted(held.edges[t], high, "left"))
            wanted += [(qid, t, r, float(goal[t]), reach[qid]) for r in range(a, b + 1)]
            places |= {(t, r) for r in range(a, b + 1)}
    asked = F.broadcast(spark.createDataFrame(wanted, "qid long, t int, range int, goal double, reach double"))
    source = held.rows if len(projections) > 1 else held.whole.withColumn("t", F.lit(0))
    pruned = source.where(F.col("range").isin(sorted({r for _, r in places})))
    near = pruned.join(asked, ["t", "range"]).withColumn("gap", F.abs(F.col("v") - F.col("goal"))).where("gap <= reach")
    return near, len(places)


def search_projections(held: StoredProjections, queries: list[TransformQuery], k: int, method: str, budget: int = 100, threshold: float = 0.5, start: float | None = None) -> DataFrame:
    """The best k of the ``budget`` rows that a measure of the raw values puts first (``index.disk_search`` names the
    measures). Intervals double until they hold the budget: a row whose measure is within reach is then among the found."""
    goals, n = held.goals(queries), held.points.count()
    need = max(1, int(np.ceil(threshold * held.family.count))) if method == "collision" else 1
    gaps = [float(np.median(np.diff(e))) for e in held.edges if len(e) > 1]
    reach = dict.fromkeys(goals, start or max(1e-9, float(np.median(gaps)) if gaps else 1.0))
    while True:
        if method == "projected_range":
            near, _ = near_values(held, goals, reach, range(1))
            own = F.create_map(*[x for q, g in goals.items() for x in (F.lit(q), F.array(*map(F.lit, map(float, g))))])
            score = F.sqrt(F.aggregate(F.zip_with("raw", F.element_at(own, F.col("qid")), lambda v, g: (v - g) * (v - g)), F.lit(0.0), lambda s, x: s + x))
            scored = near.withColumn("score", score).where("score <= reach").select("qid", "id", "score")
        elif method in ("collision", "project_tree"):
            near, _ = near_values(held, goals, reach, range(held.family.count))
            # as many gaps as projections for a row
            scored = near.groupBy("qid", "id").agg(F.sort_array(F.collect_list("gap")).alias("gaps")).where(F.size("gaps") >= need).select("qid", "id", F.element_at("gaps", need).alias("score"))
        else:
            raise ValueError(f"method {method!r} isn't known")
        ranked = scored.withColumn("place", F.row_number().over(Window.partitionBy("qid").orderBy("score", "id"))).where(F.col("place") <= budget).select("qid", "id")
        ranked = ranked.persist()
        counts = {r["qid"]: r["count"] for r in ranked.groupBy("qid").count().collect()}
        short = [q for q in goals if counts.get(q, 0) < min(budget, n)]
        if not short:
            out = verify(ranked, held.points, queries, k)
            return out
        ranked.unpersist()
        reach |= {q: 2 * reach[q] for q in short}
