"""Near duplicates by 64-bit SimHash: pigeonhole blocks, Hamming check, components.

Fingerprints are computed where the texts lie. Equal fingerprints fold into one
row first, so a group of copies costs one row however large it is. The 64
bits are split into ``BLOCKS`` blocks; two fingerprints that differ in at most
``DISTANCE`` bits agree on at least BLOCKS - DISTANCE of them, so joining on
every choice of that many blocks misses no pair, and the many key bits keep
unrelated rows apart at any input size. A bucket of the join that many near
fingerprints share is not expanded into pairs: its members are joined on
centres instead. Two fingerprints are within DISTANCE exactly if some centre is
within floor(DISTANCE / 2) bits of one (its near member) and the rest of the
other, and all that share a centre are within DISTANCE of its near members, so
one link from each to the smallest near member keeps the components.

Components come from rounds of hooking to the smallest neighbour, each round
written to the shared folder; beyond 64 rounds (paths of very many links) the
job fails, it never returns halves of a component.

Defined results: null and empty texts have fingerprint zero and link like any
other; repeated rows share a component; ties go to the smallest doc_id; a row
without doc_id has a null component_id. ``keep_one`` keeps of each group the row
with the smallest doc_id (null last), then the smallest hash of its text;
of rows that repeat both, any one; a doc_id that several rows have says nothing about the others.
"""

from __future__ import annotations

from functools import reduce
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from xform_search.llm.textkit import Words, cut, freed, pieces, sent, texts_of, together

SHINGLE, DISTANCE, BLOCKS, SEED = 4, 4, 7, 42
#: Members of a join bucket beyond which it is linked through centres and not by pairs.
CROWDED = 256


def fingerprints(texts: list[str], shingle: int = SHINGLE) -> np.ndarray:
    """Per text: a bit is set if more than half of the shingles' hashes have it."""
    words = Words(texts, spaced=True)
    size = words.ends - words.starts
    # the words joined by single spaces, one buffer for the chunk
    place = np.cumsum(size + 1) - (size + 1)
    total = int(place[-1] + size[-1]) if len(size) else 0
    flat = np.full(total, 32, np.uint8)
    if total:
        at = np.arange(int(size.sum()))
        shift = np.cumsum(size) - size
        flat[at + np.repeat(place - shift, size)] = words.buf[at + np.repeat(words.starts - shift, size)]
    raw, digest = memoryview(flat), xxhash.xxh64_intdigest
    end = place + size
    out = np.zeros(len(texts), np.uint64)
    weights = np.uint64(1) << np.arange(64, dtype=np.uint64)
    for k, (a, b) in enumerate(zip(words.first[:-1].tolist(), words.first[1:].tolist(), strict=True)):
        if a == b:
            continue
        last = max(a + 1, b - shingle + 1)
        starts, ends = place[a:last].tolist(), end[min(a + shingle, b) - 1 : b].tolist()
        h = np.fromiter([digest(raw[s:e], SEED) for s, e in zip(starts, ends, strict=True)], np.uint64, len(starts))
        ones = np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
        out[k] = weights[2 * ones > len(h)].sum(dtype=np.uint64)
    return out


def with_fingerprints(docs: DataFrame, shingle: int = SHINGLE) -> DataFrame:
    """doc_id, a hash of the text and the fingerprint as a long."""

    def run(batches):
        for piece in pieces(batches):
            own = fingerprints(texts_of(piece), shingle).view(np.int64)
            yield pa.RecordBatch.from_arrays([piece.column("doc_id"), piece.column("th"), pa.array(own)], ["doc_id", "th", "fp"])

    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("th"), F.col("text").cast("string").alias("text"))
    return own.mapInArrow(freed(run), "doc_id long, th long, fp long")


def block_masks(blocks: int = BLOCKS, distance: int = DISTANCE) -> list[int]:
    """A mask for every choice of blocks - distance blocks."""
    edge = [64 * k // blocks for k in range(blocks + 1)]
    one = [(1 << b) - (1 << a) for a, b in zip(edge, edge[1:], strict=False)]
    return [reduce(int.__or__, x) for x in combinations(one, blocks - distance)]


def signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def links(fps: DataFrame, distance: int = DISTANCE, blocks: int = BLOCKS, crowded: int = CROWDED) -> DataFrame:
    """(a, b), a < b: links between distinct fingerprints that give the same components as all pairs within the distance."""
    masks = F.array(*[F.lit(signed(m)) for m in block_masks(blocks, distance)])
    keyed = fps.select("fp", F.posexplode(masks).alias("t", "mask")).select("fp", "t", F.col("fp").bitwiseAND(F.col("mask")).alias("key"))
    buckets = keyed.groupBy("t", "key").agg(F.count("*").alias("n")).where("n > 1")
    # sorted and merged: after an explode Spark takes a table for a fraction of its size and would send it to the driver
    shared = keyed.join(buckets.hint("merge"), ["t", "key"])
    shared = cut(shared.select("fp", "t", "key", "n"))
    small = shared.where(F.col("n") <= crowded)
    left, right = small.select("t", "key", F.col("fp").alias("a")), small.select("t", "key", F.col("fp").alias("b"))
    near = left.join(right.hint("merge"), ["t", "key"]).where("a < b").where(F.bit_count(F.col("a").bitwiseXOR(F.col("b"))) <= distance).select("a", "b")
    return near.unionByName(through_centres(shared.where(F.col("n") > crowded).select("fp").distinct(), distance)).distinct()


def flips(count: int) -> str:
    """SQL: every number with ``count`` of its 64 bits set, as an array."""
    sql = " | ".join(f"shiftleft(1L, x{k})" for k in range(count)) or "0L"
    for k in range(count - 1, -1, -1):
        places = "sequence(0, 63)" if k == 0 else f"if(x{k - 1} < 63, sequence(x{k - 1} + 1, 63), cast(array() AS array<int>))"
        sql = f"transform({places}, x{k} -> {sql})" if k == count - 1 else f"flatten(transform({places}, x{k} -> {sql}))"
    return sql if count else "array(0L)"


def through_centres(fps: DataFrame, distance: int = DISTANCE) -> DataFrame:
    """Links among fingerprints of crowded buckets: each to the smallest near member of a centre it shares, rows in proportion to the fingerprints."""
    near = distance // 2
    bits = lambda some: F.expr(f"concat({', '.join(map(flips, some))})")
    flipped = lambda some, own: fps.select("fp", F.explode(bits(some)).alias("bits")).select("fp", F.col("fp").bitwiseXOR(F.col("bits")).alias("centre"), F.lit(own).alias("near"))
    centres = flipped(range(near + 1), True)
    if 2 * near < distance:
        centres = centres.unionByName(flipped([near + 1], False))
    least = centres.groupBy("centre").agg(F.min(F.when(F.col("near"), F.col("fp"))).alias("a"), F.count("*").alias("n")).where("a IS NOT NULL AND n > 1").select("centre", "a")
    return centres.join(least.hint("merge"), "centre").where("a <> fp").select(F.least("a", "fp").alias("a"), F.greatest("a", "fp").alias("b")).distinct()


def components(pairs: DataFrame, rounds: int = 64) -> DataFrame:
    """(node, root): every node of the links with the smallest node it reaches.

    Each round, every node hooks its neighbours and itself to the smallest
    node it sees (first towards larger, then towards smaller neighbours) until
    all links are stars.
    """
    edges = cut(pairs.select(F.col("a").alias("u"), F.col("b").alias("v")))
    for _ in range(rounds):
        both = together(edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v"))), 2 * edges.count())
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("x"), F.col("m").alias("y")).where("x <> y").distinct()
        # every larger node now points below itself; pull its other targets to the smallest
        low = large.groupBy("x").agg(F.min("y").alias("m"))
        small = large.join(low, "x").select("x", "y", "m")
        fresh = small.select(F.col("m").alias("u"), F.col("y").alias("v")).where("u <> v").unionByName(small.select(F.col("m").alias("u"), F.col("x").alias("v")))
        fresh = cut(fresh.distinct())
        fresh = together(fresh, fresh.count())
        # stars: no centre is another's leaf
        if fresh.join(fresh.select(F.col("v").alias("u")).distinct(), "u", "left_semi").isEmpty() and fresh.groupBy("v").count().where("count > 1").isEmpty():
            return fresh.select(F.col("v").alias("node"), F.col("u").alias("root")).unionByName(fresh.select(F.col("u").alias("node"), F.col("u").alias("root")).distinct())
        edges = fresh
    raise RuntimeError(f"components didn't settle in {rounds} rounds")


def near_groups(docs: DataFrame, distance: int = DISTANCE, shingle: int = SHINGLE) -> DataFrame:
    """doc_id, th (hash of the text), fp and grp, a name of the group."""
    rows = cut(with_fingerprints(docs, shingle))
    groups = components(links(rows.select("fp").distinct(), distance))
    # written, so that the join below stands alone and a fingerprint of very many copies can be split
    named = cut(groups.select(F.col("node").alias("fp"), F.col("root").alias("grp")))
    return rows.join(named, "fp", "left").select("doc_id", "th", "fp", F.coalesce("grp", "fp").alias("grp"))


def with_component(grouped: DataFrame) -> DataFrame:
    """The rows with component_id, the smallest doc_id of the group; null for rows without doc_id."""
    grouped = cut(grouped)
    least = cut(grouped.groupBy("grp").agg(F.min("doc_id").alias("component_id")))
    return grouped.join(least, "grp").withColumn("component_id", F.when(F.col("doc_id").isNotNull(), F.col("component_id")))


def near_duplicates(docs: DataFrame, distance: int = DISTANCE, shingle: int = SHINGLE) -> DataFrame:
    """doc_id, fp and component_id, the smallest doc_id reachable over links."""
    return with_component(near_groups(docs, distance, shingle)).select("doc_id", "fp", "component_id")


def keep_one(docs: DataFrame, find=near_groups) -> DataFrame:
    """One row of each group of near duplicates (of ``find``: doc_id, th, grp)."""
    place = F.struct(F.col("doc_id").isNull().alias("__last"), F.coalesce("doc_id", F.lit(0)).alias("__d"), F.col("th").alias("__th"))
    marked = cut(find(docs).select("grp", place.alias("place")))
    best = marked.groupBy("grp").agg(F.min("place").alias("best"))
    gone = cut(marked.join(best, "grp").where("place <> best").select("place.*").distinct())
    own = F.col("doc_id").cast("long")
    mine = [own.isNull() == F.col("__last"), F.coalesce(own, F.lit(0)) == F.col("__d"), F.xxhash64("text") == F.col("__th")]
    kept = docs.join(sent(gone), reduce(lambda a, b: a & b, mine), "left_anti")
    repeated = cut(marked.groupBy("place").count().where("count > 1").select("place.*").join(gone, ["__last", "__d", "__th"], "left_anti"))
    if repeated.isEmpty():
        return kept
    # rows that repeat id and text: any one of them
    again = kept.join(sent(repeated), reduce(lambda a, b: a & b, mine)).groupBy("__last", "__d", "__th").agg(F.first(F.struct(*[F.col(f"`{c}`") for c in docs.columns])).alias("__r")).select("__r.*")
    return kept.join(sent(repeated), reduce(lambda a, b: a & b, mine), "left_anti").unionByName(again)


def hex16(column):
    return F.lower(F.lpad(F.hex(column), 16, "0"))


def op6_simhash_near_dedup(spark, sf_dir: str) -> DataFrame:
    marked = near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return marked.select("doc_id", hex16("fp").alias("fingerprint"), F.col("component_id").cast(T.LongType()))
