"""A hash index of the points that serves every later query matrix.

Rows, brought to one length, are hashed once (T = tables x per_table quadratic
hashes). A query hashes to one bucket in each table, visits neighbouring
buckets in the order of their distance, and verifies what it finds.

Two layouts: ``inverted`` keeps (tbl, bucket, id), for queries that touch a
small share of the rows; ``inline`` keeps the buckets beside the vector, so
that one scan tests and verifies without moving a row. At the shares that low
signal allows (a tenth and more of the rows) inline is the better one.
"""

from __future__ import annotations

import heapq
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from xform_search.functions.linalg import blocks, padded
from xform_search.operators.qhash import QuadHash, balanced_scale, best_shift, hashed
from xform_search.operators.scan import Best, Stack, complete, passes, shipped, topk, vectors, usable, verify
from xform_search.operators.sketch import HELD, Sketch, chi_square_quantile, search_kept
from xform_search.plans.reduce import TransformQuery, homogenize, homogenize_query, largest_norm, normalize, widen_query

MIX = 1_000_003


def combine(codes: np.ndarray, per_table: int) -> np.ndarray:
    """The bucket of each table from its functions' codes."""
    parts = codes.reshape(*codes.shape[:-1], -1, per_table)
    out = parts[..., 0].astype(np.int64)
    for j in range(1, per_table):
        out = out * MIX + parts[..., j]
    return out


def probe_sequence(raw: np.ndarray, offsets: np.ndarray, width: float, per_table: int, count: int) -> list[tuple[int, int]]:
    """(table, bucket) of the first ``count`` buckets of each table, nearest first.

    Each function may step down or up at the cost of its squared distance to
    that edge; sets of steps come off a heap in the order of their total cost.
    """
    place = (raw + offsets) / width
    home = np.floor(place).astype(np.int64)
    out = []
    for t in range(len(raw) // per_table):
        own = slice(t * per_table, (t + 1) * per_table)
        base, within = home[own], place[own] - home[own]
        moves = sorted([(float(w * w), j, -1) for j, w in enumerate(within)] + [(float((1 - w) ** 2), j, 1) for j, w in enumerate(within)])
        out.append((t, int(combine(base[None, :], per_table)[0, 0])))
        found, queue = 1, [(moves[0][0], (0,))]
        while queue and found < count:
            cost, chosen = heapq.heappop(queue)
            if len({moves[i][1] for i in chosen}) == len(chosen):
                step = base.copy()
                for i in chosen:
                    step[moves[i][1]] += moves[i][2]
                out.append((t, int(combine(step[None, :], per_table)[0, 0])))
                found += 1
            last = chosen[-1] + 1
            if last < len(moves):
                heapq.heappush(queue, (cost + moves[last][0], (*chosen, last)))
                heapq.heappush(queue, (cost + moves[last][0] - moves[last - 1][0], (*chosen[:-1], last)))
    return out


@dataclass
class KernelAgnosticIndex:
    """Points with buckets, and all that a query needs to find its own buckets."""

    data: DataFrame
    rows: DataFrame
    family: QuadHash
    tables: int
    per_table: int
    length: float
    homogenized: bool
    layout: str
    #: False where all rows have one length already, so that no coordinate needs to fill it.
    widened: bool = True
    #: Of a stored index: into how many cells each table is cut on disk; its rows have a column ``cell``.
    cells: int = 0

    @property
    def d(self) -> int:
        return self.family.d - self.widened - self.homogenized

    def reduced(self, t: TransformQuery) -> TransformQuery:
        t = homogenize_query(t) if self.homogenized else t
        return widen_query(t) if self.widened else t

    def _asked(self, t: TransformQuery, shift="auto", scale="balanced") -> tuple[np.ndarray, float, float]:
        m = self.reduced(t).matrix
        c = balanced_scale(m, self.length) if scale == "balanced" else float(scale)
        return m, c, best_shift(m, self.length, c) if shift == "auto" else float(shift or 0.0)

    def raw_query(self, t: TransformQuery, shift="auto", scale="balanced") -> np.ndarray:
        return self.family.raw_query(*self._asked(t, shift, scale))

    def probes(self, queries: list[TransformQuery], count: int = 8, **how) -> dict[int, list[tuple[int, int]]]:
        raw = []
        for group in passes(queries):
            raw += list(self.family.raw_queries(*map(list, zip(*(self._asked(t, **how) for t in group), strict=True))))
        return {t.qid: probe_sequence(own, self.family.offsets, self.family.width, self.per_table, count) for t, own in zip(queries, raw, strict=True)}

    def size_bytes(self) -> int:
        """Bytes of buckets: 8 for a code, and 8 for each id in the inverted layout."""
        return self.rows.count() * self.tables * (16 if self.layout == "inverted" else 8)


def typical_width(reduced: DataFrame, family: QuadHash, queries: list[np.ndarray], sample: int = 400) -> float:
    """Twice the median gap between a point's and a query's raw values, on a bounded sample."""
    some = [r["vec"] for r in reduced.where(F.size("vec") == family.d).orderBy(F.xxhash64("id")).select("vec").limit(sample).collect()]
    x = family.raw(np.array(some, float)) if some else np.zeros((1, family.count))
    if not queries:
        rng = np.random.default_rng(family.seed)
        y = x[rng.permutation(len(x))]
        return float(2 * np.median(np.abs(x - y))) or 1.0
    y = np.array([family.raw_query(m, balanced_scale(m, np.linalg.norm(some[0])), 0.0) for m in queries])
    return float(2 * np.median(np.abs(x[:, None, :] - y[None, :, :]))) or 1.0


def shaped(data: DataFrame, d: int, homogenized: bool, widened: bool, length: float | None) -> tuple[DataFrame, DataFrame, float]:
    """(complete rows, rows as they are hashed, their length)."""
    good = complete(data, d)
    rows = homogenize(good) if homogenized else good.withColumn("vec", F.col("vec").cast("array<double>"))
    v = largest_norm(rows) if length is None else length
    return good, normalize(rows, v) if widened else rows, v


def build_index(data: DataFrame, d: int, tables: int = 50, per_table: int = 1, width="auto", kind: str = "spectral", layout: str = "inline", homogenized: bool = True, length: float | None = None, seed: int = 42, widened: bool = True) -> KernelAgnosticIndex:
    """Hashes every row once. ``homogenized=False`` serves queries with q = 0 only, ``widened=False`` rows of one length only; ``length`` leaves head-room for rows to come."""
    good, reduced, v = shaped(data, d, homogenized, widened, length)
    wide = d + homogenized + widened
    family = QuadHash(wide, tables * per_table, 1.0, kind, seed)
    if width == "auto":
        width = typical_width(reduced, family, [])
    drawn = family.parts if kind == "spectral" else None
    family = QuadHash(wide, tables * per_table, float(width), kind, seed)
    if drawn:
        # the draws, O(d) each, don't depend on the width: they travel with the functions, so that no task draws them again
        family.__dict__["parts"] = drawn
    index = KernelAgnosticIndex(good, None, family, tables, per_table, v, homogenized, layout, widened)
    index.rows = coded(reduced, good, index)
    return index


def coded(reduced: DataFrame, data: DataFrame, index: KernelAgnosticIndex) -> DataFrame:
    family, per_table, d, own = index.family, index.per_table, index.family.d, index.d
    ddl = "id long, vec array<double>, buckets array<long>"

    def run(batches):
        for part, x in blocks(batches, "vec", d, 4 * padded(d)):
            b = combine(family.codes(family.raw(x)), per_table)
            lists = pa.ListArray.from_arrays(pa.array(np.arange(0, b.size + 1, b.shape[1], dtype=np.int32)), pa.array(b.ravel()))
            vec = np.ascontiguousarray(x[:, :own])
            points = pa.ListArray.from_arrays(pa.array(np.arange(0, vec.size + 1, own, dtype=np.int32)), pa.array(vec.ravel()))
            yield pa.RecordBatch.from_arrays([part.column("id"), points, lists], ["id", "vec", "buckets"])

    rows = reduced.select("id", "vec").mapInArrow(run, ddl)
    if index.layout == "inverted":
        return rows.select("id", F.posexplode("buckets").alias("tbl", "bucket")).select("tbl", "bucket", "id")
    return rows


def fresh_rows(index: KernelAgnosticIndex, new: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(complete rows, their index rows) of rows to come; they may not be longer than the index allows."""
    good, reduced, _ = shaped(new, index.d, index.homogenized, index.widened, index.length)
    longest = largest_norm(homogenize(good) if index.homogenized else good.withColumn("vec", F.col("vec").cast("array<double>")))
    if longest > index.length * (1 + 1e-9):
        raise ValueError("a new row is longer than the index allows; build a part of its own")
    return good, coded(reduced, good, index)


def append_index(index: KernelAgnosticIndex, new: DataFrame) -> KernelAgnosticIndex:
    """The index with more rows; the old ones are not hashed again."""
    good, fresh = fresh_rows(index, new)
    return replace(index, data=index.data.unionByName(good, allowMissingColumns=True), rows=index.rows.unionByName(fresh))


def buckets(index: KernelAgnosticIndex) -> DataFrame:
    """(tbl, bucket, id), whatever the layout."""
    if index.layout == "inverted":
        return index.rows
    return index.rows.select("id", F.posexplode("buckets").alias("tbl", "bucket")).select("tbl", "bucket", "id")


def candidates(index: KernelAgnosticIndex, queries: list[TransformQuery], n_probe: int = 8, min_hits: int = 1, **how) -> DataFrame:
    """(qid, id, hits, first_table) of the rows that share a probed bucket: a broadcast join, probes bounded by the query batch."""
    spark = index.rows.sparkSession
    probes = [(q, t, b) for q, own in index.probes(queries, n_probe, **how).items() for t, b in own]
    wanted = spark.createDataFrame(probes, "qid long, tbl int, bucket long")
    rows = buckets(index)
    if index.cells:
        # only the cells of probed buckets are read
        rows = rows.where(F.col("cell").isin(sorted({t * index.cells + b % index.cells for _, t, b in probes}))).drop("cell")
    hit = rows.join(F.broadcast(wanted), ["tbl", "bucket"])
    return hit.groupBy("qid", "id").agg(F.count("*").alias("hits"), F.min("tbl").alias("first_table")).where(F.col("hits") >= min_hits)


def search_index(index: KernelAgnosticIndex, queries: list[TransformQuery], k: int, n_probe: int = 8, min_hits: int = 1, **how) -> DataFrame:
    """The best k of the candidates."""
    if index.layout == "inverted":
        return verify(candidates(index, queries, n_probe, min_hits, **how), index.data, queries, k)
    return _inline(index, queries, k, n_probe, min_hits, None, how)


def search_cascade(index: KernelAgnosticIndex, queries: list[TransformQuery], k: int, sketch: Sketch, keep: int, n_probe: int = 8, min_hits: int = 1, **how) -> DataFrame:
    """Index, then row sketch over what it finds, then exact distances of the ``keep`` best estimates of each task."""
    if index.layout == "inverted":
        found = candidates(index, queries, n_probe, min_hits, **how)
        return verify(verify(found, index.data, [sketch.query(t) for t in queries], keep).select("qid", "id"), index.data, queries, k)
    return _inline(index, queries, k, n_probe, min_hits, (sketch, keep, None), how)


def cascade_bounds(index: KernelAgnosticIndex, queries: list[TransformQuery], k: int, sketch: Sketch, recall: float, n_probe: int = 8, min_hits: int = 1, **how) -> dict[int, float]:
    """Estimates up to which found rows must be scored: a pilot of 4k survivors gives a k-th length, the chi-square quantile the rest."""
    pilot = search_cascade(index, queries, k, sketch, 4 * k, n_probe, min_hits, **how)
    reach = {r["qid"]: r["d"] for r in pilot.groupBy("qid").agg(F.max("dist").alias("d")).collect()}
    factor = float(np.sqrt(chi_square_quantile(recall, sketch.rows) / sketch.rows))
    return {t.qid: reach.get(t.qid, 0.0) * factor for t in queries}


def search_cascade_below(index: KernelAgnosticIndex, queries: list[TransformQuery], k: int, sketch: Sketch, recall: float = 0.8, bounds: dict[int, float] | None = None, n_probe: int = 8, min_hits: int = 1, **how) -> DataFrame:
    """The cascade with a threshold for survivors instead of a number: a task holds k rows for each query, however many rows there are."""
    bounds = bounds or cascade_bounds(index, queries, k, sketch, recall, n_probe, min_hits, **how)
    if index.layout == "inline":
        return _inline(index, queries, k, n_probe, min_hits, (sketch, k, bounds), how)
    found, d = candidates(index, queries, n_probe, min_hits, **how), queries[0].d
    by_id = {t.qid: (Stack([sketch.query(t)]), Stack([t]), bounds[t.qid] ** 2) for t in queries}
    get = shipped(index.data.sparkSession, by_id, sum(8 * (0 if f.rows is None else f.rows.size) for _, f, _ in by_id.values()))

    def run(batches):
        stacks = get()
        best = {q: Best(1, [k]) for q in stacks}
        for part, x in blocks(batches, "vec", d):
            qid, ids = part.column("qid").to_numpy(), part.column("id").to_numpy()
            for q in np.unique(qid).tolist():
                short, full, top = stacks[q]
                at = np.flatnonzero(qid == q)
                at = at[short.squared(x[at])[:, 0] <= top * (1 + 1e-12)]
                if len(at):
                    best[q].add(0, full.squared(x[at])[:, 0], ids[at])
        for q, b in best.items():
            if len(b.id[0]):
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(b.id[0]), q)), pa.array(b.id[0]), pa.array(np.sqrt(b.score[0]))], ["qid", "id", "dist"])

    joined = found.select("qid", "id").join(vectors(usable(index.data, d)), "id")
    return topk(joined.select("qid", "id", "vec").mapInArrow(run, "qid long, id long, dist double"), k)


def _places(known: np.ndarray, values: np.ndarray) -> np.ndarray:
    """Where each value stands among the sorted known ones; their number, if it doesn't."""
    if not len(known):
        return np.zeros(len(values), np.int64)
    at = np.minimum(np.searchsorted(known, values), len(known) - 1)
    return np.where(known[at] == values, at, len(known))


class Probed:
    """The probed buckets of each table, with a bit for each query that probes one."""

    def __init__(self, probes: dict[int, list[tuple[int, int]]], qids: list[int], tables: int):
        self.count, own = len(qids), [{} for _ in range(tables)]
        for j, qid in enumerate(qids):
            for t, b in probes[qid]:
                own[t].setdefault(b, []).append(j)
        self.table = []
        for held in own:
            known = sorted(held)
            # the last row is for buckets that no query probes
            bits = np.zeros((len(known) + 1, 8 * max(1, -(-len(qids) // 64))), np.uint8)
            for k, b in enumerate(known):
                np.bitwise_or.at(bits[k], np.array(held[b]) // 8, np.left_shift(1, np.array(held[b]) % 8).astype(np.uint8))
            self.table.append((np.array(known, np.int64), bits.view(np.uint64)))
        self.nbytes = sum(bits.nbytes for _, bits in self.table)

    def _spread(self, words: np.ndarray) -> np.ndarray:
        return np.unpackbits(words.view(np.uint8), axis=1, count=self.count, bitorder="little")

    def mask(self, codes: np.ndarray, min_hits: int = 1) -> np.ndarray:
        """Rows x queries: do at least ``min_hits`` tables hold the row in a bucket that the query probes?"""
        if min_hits > 1:
            hits = np.zeros((len(codes), self.count), np.uint16)
            for t, (known, bits) in enumerate(self.table):
                hits += self._spread(bits[_places(known, codes[:, t])])
            return hits >= min_hits
        return self._spread(self.words(codes)).astype(bool)

    def words(self, codes: np.ndarray) -> np.ndarray:
        out = np.zeros((len(codes), self.table[0][1].shape[1]), np.uint64)
        for t, (known, bits) in enumerate(self.table):
            out |= bits[_places(known, codes[:, t])]
        return out


def _codes(part, tables: int) -> np.ndarray:
    return np.asarray(part.column("buckets").flatten()).reshape(part.num_rows, tables)


def hit_counts(rows: DataFrame, probed: Probed) -> DataFrame:
    """(n): each task's number of pairs of a query and a row of an inline index that share a bucket, in one scan of the buckets alone."""
    get = shipped(rows.sparkSession, probed, probed.nbytes)

    def run(batches):
        p, n = get(), 0
        for batch in batches:
            n += int(np.bitwise_count(p.words(_codes(batch, len(p.table)))).sum(dtype=np.int64))
        yield pa.RecordBatch.from_arrays([pa.array([n])], ["n"])

    return rows.select("buckets").mapInArrow(run, "n long")


def candidate_count(index: KernelAgnosticIndex, queries: list[TransformQuery], n_probe: int = 8, **how) -> int:
    """The number of ``candidates``; of an inline index without making them."""
    if index.layout != "inline" or index.cells:
        return candidates(index, queries, n_probe, **how).count()
    probed = Probed(index.probes(queries, n_probe, **how), [t.qid for t in queries], index.tables)
    return hit_counts(index.rows, probed).agg(F.sum("n")).first()[0] or 0


def _inline(index, queries, k, n_probe, min_hits, filtered, how):
    if index.layout != "inline":
        raise ValueError("this search needs the inline layout")
    probed = Probed(index.probes(queries, n_probe, **how), [t.qid for t in queries], index.tables)
    return probed_search(index.rows.select("id", "vec", "buckets"), probed, queries, k, min_hits, filtered)


def probed_search(rows: DataFrame, probed: Probed, queries: list[TransformQuery], k: int, min_hits: int = 1, filtered=None) -> DataFrame:
    """One scan of (id, vec, buckets) that tests and verifies. ``filtered``: sketch, rows kept by it, and bounds of the estimates or None."""
    d, qids = queries[0].d, [t.qid for t in queries]
    by_estimate = bool(filtered) and not filtered[2]
    if by_estimate and filtered[1] > HELD:
        held = shipped(rows.sparkSession, probed, probed.nbytes)

        def fits(part, own):
            at = [qids.index(q) for q in own]
            return held().mask(_codes(part, len(held().table)), min_hits)[:, at]

        return search_kept(rows, queries, filtered[0], filtered[1], k, fits)
    short = [Stack([filtered[0].query(t)]) for t in queries] if filtered else None
    bounds = [filtered[2][t.qid] ** 2 * (1 + 1e-12) for t in queries] if filtered and filtered[2] else None
    keep = filtered[1] if filtered else k
    full = [Stack([t]) for t in queries]
    get = shipped(rows.sparkSession, (probed, short, full), probed.nbytes + sum(8 * (0 if s.rows is None else s.rows.size) for s in full))

    def run(batches):
        own, estimates, exact = get()
        best = Best(len(qids), [keep] * len(qids), int(by_estimate))
        for part, x in blocks(batches, "vec", d, len(qids)):
            ids, near = part.column("id").to_numpy(), own.mask(_codes(part, len(own.table)), min_hits)
            for j in np.flatnonzero(near.any(axis=0)):
                at = np.flatnonzero(near[:, j])
                if bounds:
                    at = at[estimates[j].squared(x[at])[:, 0] <= bounds[j]]
                if not len(at):
                    continue
                if by_estimate:
                    score = estimates[j].squared(x[at])[:, 0]
                    to = best.enter(j, score)
                    if len(to):
                        best.add(j, score[to], ids[at[to]], exact[j].squared(x[at[to]]))
                else:
                    best.add(j, exact[j].squared(x[at])[:, 0], ids[at])
        for j, qid in enumerate(qids):
            if len(best.id[j]):
                score = np.sqrt(best.score[j])
                dist = np.sqrt(best.extra[j][:, 0]) if by_estimate else score
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(dist), qid)), pa.array(best.id[j]), pa.array(score), pa.array(dist)], ["qid", "id", "estimate", "dist"])

    found = rows.mapInArrow(run, "qid long, id long, estimate double, dist double")
    if by_estimate:
        found = topk(found, keep, "estimate").drop("rank")
    return topk(found.select("qid", "id", "dist"), k)


def build_parts(data: DataFrame, d: int, parts: int, lengths: list[float] | None = None, **how) -> list[KernelAgnosticIndex]:
    """An index for each range of the vectors' lengths, each with its own longest row: shorter rows lose less of their signal to the filling coordinate."""
    from xform_search.operators.qhash import norm_parts

    marked = norm_parts(complete(data, d), parts)
    return [build_index(marked.where(F.col("part") == p).drop("part", "length"), d, length=lengths[p] if lengths else None, **how) for p in range(parts)]


def search_parts(indexes: list[KernelAgnosticIndex], data: DataFrame, queries: list[TransformQuery], k: int, n_probe: int = 8, min_hits: int = 1, **how) -> DataFrame:
    """The best k over the candidates of all parts; each part has its own probes."""
    found = None
    for index in indexes:
        own = candidates(index, queries, n_probe, min_hits, **how).select("qid", "id")
        found = own if found is None else found.unionByName(own)
    return verify(found, data, queries, k)


def curve(found: DataFrame, truth: DataFrame, tables: int, n: int, queries: int) -> DataFrame:
    """(tables, recall, selectivity) for every number of tables; ``found``: qid, id, first_table."""
    good = found.join(truth.select("qid", "id"), ["qid", "id"], "left_semi").groupBy("first_table").agg(F.count("*").alias("good"))
    seen = found.groupBy("first_table").agg(F.count("*").alias("seen"))
    every = found.sparkSession.range(tables).select(F.col("id").cast("int").alias("first_table"))
    # one row for each table: at most a few hundred
    running = Window.orderBy("first_table").rowsBetween(Window.unboundedPreceding, 0)
    t = truth.count()
    rows = every.join(seen, "first_table", "left").join(good, "first_table", "left").na.fill(0)
    return rows.select((F.col("first_table") + 1).cast("long").alias("tables"), (F.sum("good").over(running) / F.lit(max(1, t))).alias("recall"), (F.sum("seen").over(running) / F.lit(max(1, n * queries))).alias("selectivity"))


def tables_to_recall(index: KernelAgnosticIndex, queries: list[TransformQuery], truth: DataFrame, n_probe: int = 8, **how) -> DataFrame:
    """The curve of an index from one pass: the first table that finds a pair decides."""
    return curve(candidates(index, queries, n_probe, **how), truth, index.tables, index.data.count(), len(queries))


def recall_curves(index: KernelAgnosticIndex, groups: list[list[TransformQuery]], truths: list[dict[int, list[int]]], n_probe: int = 8, **how) -> list[list[tuple[int, float, float]]]:
    """(tables, recall, selectivity) for every number of tables and group of queries; ``truths``: of each group the ids of each query's best.

    One scan of an inline index for all groups. A task keeps two counts for each
    group and table: of the pairs that this table is the first to find, and of
    the true ones among them. No pair leaves it.
    """
    if index.layout != "inline":
        raise ValueError("this count needs the inline layout")
    every = [replace(t, qid=j) for j, t in enumerate(t for g in groups for t in g)]
    probes = index.probes(every, n_probe, **how)
    # a bit for each query; a group starts a word of its own
    words = [-(-len(g) // 64) for g in groups]
    edge = np.cumsum([0, *words])
    spot = [64 * edge[g] + j for g, own in enumerate(groups) for j in range(len(own))]
    flag = lambda j: (spot[j] // 64, np.uint64(1) << np.uint64(spot[j] % 64))
    own: list[dict[int, list[int]]] = [{} for _ in range(index.tables)]
    for j, found in probes.items():
        for t, b in found:
            own[t].setdefault(b, []).append(j)
    table = []
    for held in own:
        known = np.array(sorted(held), np.int64)
        # the last row is for buckets that no query probes
        bits = np.zeros((len(known) + 1, edge[-1]), np.uint64)
        for k, b in enumerate(known.tolist()):
            for j in held[b]:
                w, one = flag(j)
                bits[k, w] |= one
        table.append((known, bits))
    wanted: dict[int, list[int]] = {}
    for j, (g, t) in enumerate((g, t) for g, own_ in enumerate(groups) for t in own_):
        for i in truths[g].get(t.qid, ()):
            wanted.setdefault(i, []).append(j)
    true_ids = np.array(sorted(wanted), np.int64)
    true_bits = np.zeros((len(true_ids) + 1, edge[-1]), np.uint64)
    for k, i in enumerate(true_ids.tolist()):
        for j in wanted[i]:
            w, one = flag(j)
            true_bits[k, w] |= one
    get = shipped(index.rows.sparkSession, (table, true_ids, true_bits), sum(b.nbytes for _, b in table) + true_bits.nbytes)
    starts, count = edge[:-1], len(groups)

    def run(batches):
        tables, ids, true = get()
        seen, good = np.zeros((len(tables), count), np.int64), np.zeros((len(tables), count), np.int64)
        for batch in batches:
            for part in (batch.slice(a, 4096) for a in range(0, batch.num_rows, 4096)):
                codes = np.asarray(part.column("buckets").flatten()).reshape(part.num_rows, len(tables))
                aim = true[_places(ids, part.column("id").to_numpy())]
                done = np.zeros_like(aim)
                for t, (known, bits) in enumerate(tables):
                    fresh = bits[_places(known, codes[:, t])] & ~done
                    done |= fresh
                    seen[t] += np.add.reduceat(np.bitwise_count(fresh).sum(axis=0, dtype=np.int64), starts)
                    good[t] += np.add.reduceat(np.bitwise_count(fresh & aim).sum(axis=0, dtype=np.int64), starts)
        yield pa.RecordBatch.from_arrays([pa.array(np.repeat(np.arange(len(tables)), count)), pa.array(np.tile(np.arange(count), len(tables))), pa.array(seen.ravel()), pa.array(good.ravel())], ["tbl", "grp", "seen", "good"])

    counts = index.rows.select("id", "buckets").mapInArrow(run, "tbl long, grp long, seen long, good long")
    seen, good = np.zeros((index.tables, count)), np.zeros((index.tables, count))
    for r in counts.groupBy("tbl", "grp").agg(F.sum("seen").alias("seen"), F.sum("good").alias("good")).collect():
        seen[r["tbl"], r["grp"]], good[r["tbl"], r["grp"]] = r["seen"], r["good"]
    n = index.data.count()
    out = []
    for g, own_ in enumerate(groups):
        recall = np.cumsum(good[:, g]) / max(1, sum(map(len, truths[g].values())))
        share = np.cumsum(seen[:, g]) / max(1, n * len(own_))
        out.append([(t + 1, float(r), float(s)) for t, (r, s) in enumerate(zip(recall, share, strict=True))])
    return out


def tune_tables(index: KernelAgnosticIndex, queries: list[TransformQuery], truth: DataFrame, target: float, n_probe: int = 8) -> int:
    """The fewest tables that reach the target recall, or all."""
    row = tables_to_recall(index, queries, truth, n_probe).where(F.col("recall") >= target).agg(F.min("tables").alias("t")).first()
    return int(row["t"] or index.tables)


def disk_search(data: DataFrame, d: int, queries: list[TransformQuery], k: int, method: str, projections: int = 16, budget: int = 100, threshold: float = 0.5, kind: str = "spectral", seed: int = 42, length: float | None = None) -> DataFrame:
    """Searches over the raw values of the hashes, for points kept on disk.

    ``collision``: a point counts a collision for each projection within a
    radius of the query's, the radius grows until enough points have
    ``threshold`` of all; ``projected_range``: the points nearest in the
    projections' space; ``project_tree``: the points nearest in any one
    projection. ``budget`` points are verified for each query.
    """
    good = complete(data, d)
    shaped = homogenize(good)
    v = largest_norm(shaped) if length is None else length
    family = QuadHash(d + 2, projections, 1.0, kind, seed)
    raw = hashed(normalize(shaped, v), family, "raw")
    goals = {}
    for t in queries:
        m = widen_query(homogenize_query(t)).matrix
        c = balanced_scale(m, v)
        goals[t.qid] = family.raw_query(m, c, best_shift(m, v, c))
    need = max(1, int(np.ceil(threshold * projections)))

    def score(x, goal):
        gap = np.sort(np.abs(x - goal), axis=1)
        if method == "collision":
            return gap[:, need - 1]
        if method == "projected_range":
            return np.sqrt((gap**2).sum(axis=1))
        if method == "project_tree":
            return gap[:, 0]
        raise ValueError(f"method {method!r} isn't known")

    def run(batches):
        best = Best(len(goals), [budget] * len(goals))
        for part, x in blocks(batches, "raw", projections):
            ids = part.column("id").to_numpy()
            for j, goal in enumerate(goals.values()):
                best.add(j, score(x, goal), ids)
        for j, qid in enumerate(goals):
            if len(best.id[j]):
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(best.id[j]), qid)), pa.array(best.id[j]), pa.array(best.score[j])], ["qid", "id", "dist"])

    return verify(topk(raw.mapInArrow(run, "qid long, id long, dist double"), budget), good, queries, k)
