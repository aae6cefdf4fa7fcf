"""Near copies by five-word shingles at Jaccard 0.8: SimHash, verified, and an exact join for what its bits don't reach.

A text is the set of hashes of its runs of ``SHINGLE`` words. Two texts are
near copies if their sets' Jaccard similarity is at least NUM / DEN. SimHash
fingerprints of the sets link what lies within ``simhash.DISTANCE`` bits; at a
similarity of 0.8 about ten of 64 bits differ, and a bound that wide leaves
blocks too short to tell texts apart, so fingerprints alone would lose most
pairs. The rest is found by a set join that loses none:

1. With the hashes of every set in one common order, two such sets share one
   of their first n - ceil(0.8 n) + 1 hashes (n the set's size). Any common
   order will do; hashes that a sample of the texts often has come last, so
   that passages common to many texts don't join them.
2. A hash that two sets have gives a pair. Only hashes of more sets are looked
   up again (a bucket): the first hash that a pair shares must lie in the first
   ninth of the smaller set, else too few are left, and buckets without such a
   set are dropped.
3. Pairs that share enough first hashes for 0.8 to be possible are verified on
   the whole sets, those of the fingerprints as well.

Equal sets fold by key before that. In a crowded bucket each set is verified
against a middle one first; only buckets whose sets are then still in different
components are expanded into pairs, and of them only pairs across components.

Defined results: texts of fewer than five words are one shingle; null and
texts without words are copies of each other; ties go to the smallest doc_id;
rows without doc_id have a null component_id.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from xform_search.llm import simhash
from xform_search.llm.simhash import components
from xform_search.llm.textkit import Words, cut, freed, pieces, sent, texts_of, together

SHINGLE, NUM, DEN = 5, 4, 5
#: Sets of one bucket beyond which it is linked to its least set first.
CROWDED = 64
#: One text in so many is sampled for common shingles; those in more than COMMON sets of the sample, COMMON_MOST at most.
SAMPLE, COMMON, COMMON_MOST = 16, 3, 200_000
_PLACE = np.random.default_rng(5).integers(1, 1 << 63, SHINGLE, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def mixed(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(31))) * np.uint64(0x7FB5D329728EA185)
    h = (h ^ (h >> np.uint64(27))) * np.uint64(0x81DADEF4BC2DD44D)
    return h ^ (h >> np.uint64(33))


def shingle_sets(texts: list[str], common: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Every text's distinct shingles in the common order, all in one array, and where each text's begin (one more entry than texts)."""
    words = Words(texts, spaced=True)
    first, count = words.first[:-1], words.counts
    own = np.where(count > 0, np.maximum(1, count - SHINGLE + 1), 0)
    owner = np.repeat(np.arange(len(texts)), own)
    at = np.arange(len(owner)) - np.repeat(np.cumsum(own) - own, own) + first[owner]
    word = np.concatenate((mixed(words.hashes()), np.zeros(SHINGLE, np.uint64)))
    end = words.first[1:][owner]
    h = np.zeros(len(at), np.uint64)
    for k in range(SHINGLE):
        h += np.where(at + k < end, word[at + k], np.uint64(0)) * _PLACE[k]
    # 63 bits; the top bit sends common shingles to the end
    h = mixed(h) >> np.uint64(1)
    if common is not None and len(common) and len(h):
        found = common[np.minimum(np.searchsorted(common, h), len(common) - 1)] == h
        h |= found.astype(np.uint64) << np.uint64(63)
    order = np.lexsort((h, owner))
    h, owner = h[order], owner[order]
    fresh = np.ones(len(h), bool)
    fresh[1:] = (h[1:] != h[:-1]) | (owner[1:] != owner[:-1])
    h, owner = h[fresh], owner[fresh]
    return h, np.searchsorted(owner, np.arange(len(texts) + 1))


def set_keys(h: np.ndarray, edge: np.ndarray) -> np.ndarray:
    """A hash of each set, whatever its order."""
    total = np.concatenate((np.zeros(1, np.uint64), np.cumsum(mixed(h & np.uint64((1 << 63) - 1)), dtype=np.uint64)))
    return mixed(total[edge[1:]] - total[edge[:-1]] + np.diff(edge).astype(np.uint64))


def arrays(h: np.ndarray, edge: np.ndarray, size: np.ndarray) -> pa.Array:
    """The first ``size`` of each set as lists of longs."""
    at = np.arange(int(size.sum())) - np.repeat(np.cumsum(size) - size, size) + np.repeat(edge[:-1], size)
    return pa.ListArray.from_arrays(pa.array(np.concatenate(([0], np.cumsum(size))), pa.int32()), pa.array(h[at].view(np.int64)))


def set_fingerprints(h: np.ndarray, edge: np.ndarray) -> np.ndarray:
    """Of each set its 64-bit SimHash: a bit is set if more than half of the hashes have it."""
    out = np.zeros(len(edge) - 1, np.uint64)
    size = np.diff(edge)
    full = np.flatnonzero(size)
    if len(full):
        bits = np.unpackbits(mixed(h & np.uint64((1 << 63) - 1)).view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        ones = np.add.reduceat(bits, edge[full], axis=0, dtype=np.int32)
        out[full] = np.packbits(2 * ones > size[full, None], axis=1, bitorder="little").view(np.uint64)[:, 0]
    return out


ROW = ["doc_id", "th", "key", "fp", "n", "hs"]


def with_sets(docs: DataFrame, common: np.ndarray | None = None, whole: bool = False) -> DataFrame:
    """doc_id, a hash of the text, its set's key, fingerprint and size, and the first hashes that a near copy must share one of (or all of them)."""

    def run(batches):
        for piece in pieces(batches):
            h, edge = shingle_sets(texts_of(piece), common)
            n = np.diff(edge)
            size = n if whole else np.where(n > 0, n - -(-n * NUM // DEN) + 1, 0)
            prints = np.zeros(len(n), np.uint64) if whole else set_fingerprints(h, edge)
            yield pa.RecordBatch.from_arrays([piece.column("doc_id"), piece.column("th"), pa.array(set_keys(h, edge).view(np.int64)), pa.array(prints.view(np.int64)), pa.array(n), arrays(h, edge, size)], ROW)

    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("th"), F.col("text").cast("string").alias("text"))
    return own.mapInArrow(freed(run), "doc_id long, th long, key long, fp long, n long, hs array<long>")


def common_shingles(docs: DataFrame, sample: int = SAMPLE) -> np.ndarray:
    """Shingles that many sets of a sample hold, sorted; a bounded number."""
    some = with_sets(docs.where(F.pmod(F.xxhash64("text"), F.lit(sample)) == 0), whole=True)
    counts = some.select("key", F.explode("hs").alias("h")).groupBy("h").agg(F.count("*").alias("c"), F.min("key").alias("a"), F.max("key").alias("z"))
    often = counts.where(F.col("c") > COMMON).where("a <> z").orderBy(F.desc("c"), "h").limit(COMMON_MOST).select("h")
    return np.sort(np.array([r["h"] for r in often.collect()], np.int64).view(np.uint64))


def both_sides(pairs: DataFrame) -> DataFrame:
    """The keys of written pairs."""
    return cut(together(pairs.select(F.explode(F.array("a", "b")).alias("key")), pairs.count()).distinct())


def verified(pairs: DataFrame, docs: DataFrame, sets: DataFrame) -> DataFrame:
    """The pairs (a, b) of keys whose whole sets are similar enough; the text of one row stands for each set."""
    pairs = cut(able(pairs, sets))
    chosen = cut(sets.select("key", "th").join(sent(both_sides(pairs)), "key", "left_semi").select(F.col("th").alias("__th")))
    texts = docs.select("doc_id", "text").join(sent(chosen), F.xxhash64("text") == F.col("__th"), "left_semi")
    whole = cut(with_sets(texts, whole=True).groupBy("key").agg(F.first("hs").alias("hs")))
    both = pairs.join(whole.select(F.col("key").alias("a"), F.col("hs").alias("h1")), "a").join(whole.select(F.col("key").alias("b"), F.col("hs").alias("h2")), "b")
    shared = F.size(F.array_intersect("h1", "h2"))
    return cut(both.where(shared * (NUM + DEN) >= (F.size("h1") + F.size("h2")) * NUM).select("a", "b"))


def able(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """The pairs whose sizes and first hashes leave 0.8 possible.

    Of the side whose first hashes end earlier in the order only those behind
    them can still be shared, and of the other those behind that place.
    """
    pairs = cut(pairs)
    own = cut(sets.select("key", "n", "hs").join(sent(both_sides(pairs)), "key", "left_semi"))
    both = pairs.join(own.select(F.col("key").alias("a"), F.col("hs").alias("h1"), F.col("n").alias("n1")), "a").join(own.select(F.col("key").alias("b"), F.col("hs").alias("h2"), F.col("n").alias("n2")), "b")
    both = both.where(f"least(n1, n2) * {DEN} >= greatest(n1, n2) * {NUM}")
    # as unsigned numbers
    rank = lambda h: f"({h} ^ -9223372036854775808)"
    place = f"least({rank('element_at(h1, -1)')}, {rank('element_at(h2, -1)')})"
    left = " , ".join(f"n{k} - size(filter(h{k}, x -> {rank('x')} <= {place}))" for k in (1, 2))
    return both.where(F.expr(f"(size(array_intersect(h1, h2)) + least({left})) * {NUM + DEN} >= (n1 + n2) * {NUM}")).select("a", "b")


def ordered_pairs(pairs: DataFrame) -> DataFrame:
    return pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).where("a <> b").distinct()


def by_fingerprint(sets: DataFrame) -> DataFrame:
    """(a, b): keys whose fingerprints SimHash links, each fingerprint's least key standing for it, and each of its other keys with that one."""
    least = cut(sets.groupBy("fp").agg(F.min("key").alias("least")))
    same = sets.select("fp", "key").join(least, "fp").where("key <> least").select(F.col("least").alias("a"), F.col("key").alias("b"))
    near = simhash.links(least.select("fp"))
    ends = near.join(least.select(F.col("fp").alias("a"), F.col("least").alias("k1")), "a").join(least.select(F.col("fp").alias("b"), F.col("least").alias("k2")), "b")
    return same.unionByName(ends.select(F.col("k1").alias("a"), F.col("k2").alias("b")))


def links(docs: DataFrame, sets: DataFrame, crowded: int = CROWDED) -> DataFrame:
    """(a, b): links between keys of sets that give the same components as all similar pairs."""
    hashes = sets.select("key", "n", F.posexplode("hs").alias("i", "h"))
    buckets = cut(hashes.groupBy("h").agg(F.count("*").alias("m"), F.min("key").alias("a"), F.max("key").alias("b")).where("m > 1"))
    # the first hash that a pair shares lies so early in the smaller set that all from there on could be shared
    early = F.expr(f"i * {NUM + DEN} <= n * {DEN - NUM}")
    many = hashes.join(sent(cut(buckets.where("m > 2").select("h", "m"))), "h")
    useful = cut(many.groupBy("h").agg(F.max(early).alias("early")).where("early").select("h"))
    members = cut(many.join(sent(useful), "h", "left_semi"))
    # the set with the fewest rarer hashes is in the middle of a bucket
    full = members.where(F.col("m") > crowded)
    centres = full.groupBy("h").agg(F.min(F.struct("i", "key")).alias("centre")).select("h", F.col("centre.key").alias("a"))
    stars = full.join(centres, "h").select("a", F.col("key").alias("b"))
    found = verified(ordered_pairs(by_fingerprint(sets).unionByName(buckets.where("m = 2").select("a", "b")).unionByName(stars)), docs, sets)
    roots = cut(components(found))
    marked = members.join(sent(roots), F.col("key") == F.col("node"), "left").select("h", "key", "n", "i", F.coalesce("root", "key").alias("root"))
    apart = marked.groupBy("h").agg(F.min("root").alias("r1"), F.max("root").alias("r2")).where("r1 <> r2").select("h")
    rest = cut(marked.join(apart, "h", "left_semi"))
    small = rest.where(early).select("h", F.col("key").alias("k1"), F.col("n").alias("n1"), F.col("i").alias("i1"), F.col("root").alias("r1"))
    large = rest.select("h", F.col("key").alias("k2"), F.col("n").alias("n2"), F.col("i").alias("i2"), F.col("root").alias("r2"))
    possible = F.expr(f"r1 <> r2 AND n1 <= n2 AND n1 * {DEN} >= n2 * {NUM} AND least(n1 - i1, n2 - i2) * {NUM + DEN} >= (n1 + n2) * {NUM}")
    pairs = small.join(large, "h").where(possible).select(F.col("k1").alias("a"), F.col("k2").alias("b"))
    return found.unionByName(verified(ordered_pairs(pairs), docs, sets))


def near_groups(docs: DataFrame, crowded: int = CROWDED) -> DataFrame:
    """doc_id, th (hash of the text) and grp, a name of its group of near copies."""
    rows = cut(with_sets(docs, common_shingles(docs)))
    sets = cut(rows.where("n > 0").groupBy("key").agg(F.first("hs").alias("hs"), F.min("n").alias("n"), F.min("fp").alias("fp"), F.min("th").alias("th")))
    groups = components(links(docs, sets, crowded))
    # written, so that the join below stands alone and a set of very many copies can be split
    named = cut(groups.select(F.col("node").alias("key"), F.col("root").alias("grp")))
    return rows.select("doc_id", "th", "key").join(sent(named), "key", "left").select("doc_id", "th", F.coalesce("grp", "key").alias("grp"))


def near_copies(docs: DataFrame, crowded: int = CROWDED) -> DataFrame:
    """doc_id and component_id, the smallest doc_id reachable over near copies."""
    return simhash.with_component(near_groups(docs, crowded)).select("doc_id", "component_id")
