"""Line dedup by a deletion-neighbourhood join, in DataFrame functions only.

A line goes if an earlier one (by doc_id, then place in the text) equals it or
is within ``MAX_EDITS`` (one inserted, deleted or replaced character); the
earliest stays. Equal lines fold first, so a line in a third of all documents
costs one row from there on. Then, for the distinct lines:

1. Two lines one edit apart agree on their first or on their last half.
   Lines that share neither half with another are done (no loss).
2. For the rest, an edit lies in one block of ``BLOCK`` characters and all in
   front of and behind the block agrees. Blocks whose surroundings no other
   line has are done (no loss).
3. In the remaining blocks the deletion neighbourhood is emitted as hashed
   keys: the line without each character of the block (a "variant"), and the
   line itself in the spelling its longer neighbours reach ("self"). Variants
   with equal key and place are one replacement apart, and a variant and a
   self with equal key one insertion apart. So the earliest of each such class
   answers for all of it, and no pairs within a class are formed.
4. Each line and the earliest of its classes are verified: what follows their
   first difference must agree, which takes time in proportion to the line.

Each block is hashed once; what lies in front of and behind a block is a hash
of the blocks' hashes, so a line of megabytes costs little more than its length.

Defined results: lines are cut at newlines and compared without outer spaces;
empty lines and those under ``min_chars`` characters always stay, and those under
``near_chars`` go only if an earlier line equals them; null texts stay null; rows
that repeat doc_id and text count as one document and keep the same lines; a
null doc_id comes before all others. Other columns pass through untouched,
whatever their names (those of the working columns begin with two
underscores); ``n_chars`` follows the text where it is a column.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from xform_search.llm.textkit import cut

MAX_EDITS, MIN_CHARS, NEAR_CHARS, BLOCK = 1, 1, 20, 64
#: Characters from which a line is cut into blocks of BLOCK * BLOCK, and up to which Spark's edit distance is the faster check.
LONG, SHORT = 65536, 256
_D = "coalesce(cast(doc_id AS bigint), -9223372036854775808L)"
_ID = ("__d", "__h", "__p")


def lines_of(docs: DataFrame, min_chars: int = MIN_CHARS) -> DataFrame:
    """__d, __h (document), __p (place of the line), t (trimmed line)."""
    rows = docs.select(F.expr(_D).alias("__d"), F.expr("xxhash64(text)").alias("__h"), F.posexplode(F.split(F.col("text").cast("string"), "\n", -1)).alias("__p", "t"))
    return rows.select(*_ID, F.trim("t").alias("t")).where(F.char_length("t") >= min_chars)


def distinct_lines(lines: DataFrame, near_chars: int = NEAR_CHARS) -> DataFrame:
    """The earliest place of each distinct line and the keys of its halves; none for lines under ``near_chars``."""
    half = lambda n: f"shiftleft(1, char_length(bin({n} div 2)) - 1)"
    keyed = lines.withColumn("n", F.char_length("t")).withColumn("p", F.expr(half("(n - 1)"))).withColumn("q", F.expr(half("n")))
    ends = "xxhash64('a', {0}, left(t, {0})), xxhash64('z', {0}, right(t, {0}))"
    keys = F.expr(f"CASE WHEN n < {near_chars} THEN cast(array() AS array<bigint>) WHEN p = q THEN array({ends.format('p')}) ELSE array({ends.format('p')}, {ends.format('q')}) END")
    hashed = keyed.select(F.struct(*_ID).alias("id"), F.expr("xxhash64(t)").alias("m1"), F.expr("xxhash64(7, t)").alias("m2"), keys.alias("keys"))
    return hashed.groupBy("m1", "m2").agg(F.min("id").alias("id"), F.min("keys").alias("keys")).select("id.*", "keys")


def sharing(rows: DataFrame, key: str) -> DataFrame:
    """The rows whose key another row's line has too. Lines are told apart by a hash of their place: numbers aggregate without a sort."""
    place = F.xxhash64(*_ID)
    many = rows.groupBy(key).agg(F.min(place).alias("a"), F.max(place).alias("z")).where("a <> z").select(key)
    return rows.join(many, key)


def with_text(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """The lines at these places."""
    places = ids.groupBy("__d", "__h").agg(F.collect_list("__p").alias("ps"))
    keyed = docs.select(F.expr(_D).alias("__d"), F.expr("xxhash64(text)").alias("__h"), "text").where("text IS NOT NULL")
    picked = keyed.join(places, ["__d", "__h"]).select("__d", "__h", F.expr("transform(ps, p -> struct(p AS p, trim(element_at(split(text, '\n', -1), p + 1)) AS t))").alias("ls"))
    return picked.select("__d", "__h", F.explode("ls").alias("l")).select("__d", "__h", F.col("l.p").alias("__p"), F.col("l.t").alias("t")).distinct()


def chunks(t: str, w: str, block: int) -> str:
    """SQL: the text in pieces of w characters (``block`` or its square)."""
    cut_at = lambda k: f"regexp_extract_all({t}, '(?s).{{1,{k}}}', 0)"
    return f"CASE WHEN char_length({t}) <= {w} THEN filter(array({t}), x -> x <> '') WHEN {w} = {block} THEN {cut_at(block)} ELSE {cut_at(block * block)} END"


def framed_blocks(texts: DataFrame, block: int = BLOCK, long: int = LONG) -> DataFrame:
    """Of each line (places, t, n) its blocks as variants (self = 0) and as what a longer neighbour's variant becomes (self = 1): mid, and a hash of what surrounds it."""
    # larger blocks for very long lines; neighbours in length meet in a common size
    size = lambda n: f"CASE WHEN {n} < {long} THEN {block} ELSE {block * block} END"
    sized = texts.select("*", F.explode(F.expr(f"array_distinct(array({size('(n - 1)')}, {size('n')}, {size('(n + 1)')}))")).alias("w"))
    cut_up = sized.select(*_ID, "n", "w", F.expr(chunks("t", "w", block)).alias("c"), F.expr(chunks("substr(t, w)", "w", block)).alias("c1"))
    hashed = cut_up.select(*_ID, "n", "w", "c", F.expr("transform(c, x -> xxhash64(x))").alias("h"), F.expr("transform(c1, x -> xxhash64(x))").alias("h1"))
    blocks = hashed.select("*", F.explode(F.expr("sequence(0, n div w)")).alias("b"))
    blocks = blocks.withColumn("pre", F.expr("xxhash64(w, b, slice(h, 1, b))")).withColumn("block", F.expr("coalesce(get(c, b), '')"))
    variant = blocks.where("b * w < n").select(*_ID, "pre", F.lit(0).alias("self"), F.col("block").alias("mid"), F.expr("xxhash64(slice(h, b + 2, n))").alias("post"))
    own = blocks.select(*_ID, "pre", F.lit(1).alias("self"), F.expr("left(block, w - 1)").alias("mid"), F.expr("xxhash64(slice(h1, b + 1, n))").alias("post"))
    return variant.unionByName(own).withColumn("frame", F.xxhash64("pre", "post"))


def one_edit(block: int = BLOCK, short: int = SHORT) -> str:
    """SQL: are the different texts t1 and t2 one edit apart? Beyond ``short`` characters in linear time, from the place m of their first difference."""
    piece = lambda side: f"coalesce(get(p.{side}, cast(f - 1 AS int)), '')"
    where = f"(f - 1) * {block} + array_position(transform(sequence(1, {block}), k -> substr({piece('a')}, k, 1) = substr({piece('z')}, k, 1)), false)"
    rest = lambda t, by: f"substr({t}, cast(m + {by} AS int))"
    same = " OR ".join(f"{rest('t1', i)} = {rest('t2', j)}" for i, j in ((1, 1), (0, 1), (1, 0)))
    # exists over one element names a value that is used more than once
    from_place = f"exists(array(array_position(zip_with(p.a, p.z, (x, y) -> x <=> y), false)), f -> f > 0 AND exists(array({where}), m -> {same}))"
    by_place = f"exists(array(struct({chunks('t1', str(block), block)} AS a, {chunks('t2', str(block), block)} AS z)), p -> {from_place})"
    return f"CASE WHEN greatest(char_length(t1), char_length(t2)) <= {short} THEN levenshtein(t1, t2, {MAX_EDITS}) = 1 ELSE {by_place} END"


def near_lines(docs: DataFrame, firsts: DataFrame) -> DataFrame:
    """The places of distinct lines that an earlier distinct line is one edit away from."""
    halves = sharing(firsts.select(*_ID, F.explode("keys").alias("key")), "key").select(*_ID).distinct()
    texts = cut(with_text(docs, halves)).withColumn("n", F.char_length("t"))
    open_ = cut(sharing(framed_blocks(texts), "frame"))
    keys = open_.where("self = 0").select(*_ID, "frame", F.posexplode(F.expr("transform(sequence(1, char_length(mid)), j -> xxhash64(frame, concat(left(mid, j - 1), substr(mid, j + 1))))")).alias("i", "k"))
    keys = keys.select(*_ID, "k", "i").unionByName(open_.where("self = 1").select(*_ID, F.expr("xxhash64(frame, mid)").alias("k"), F.lit(-1).alias("i")))
    least = F.min(F.struct(*_ID))
    classes = keys.groupBy("k", "i").agg(least.alias("first"))
    selves = classes.where("i = -1").select("k", F.col("first").alias("self_first"))
    variants = classes.where("i >= 0").groupBy("k").agg(F.min("first").alias("variant_first"))
    member = keys.join(classes, ["k", "i"]).join(selves, "k", "left").join(variants, "k", "left")
    earlier = F.expr("CASE WHEN i = -1 THEN variant_first ELSE least(first, self_first) END")
    pairs = member.select(F.struct(*_ID).alias("id"), earlier.alias("early")).where("early < id").distinct()
    mine, theirs = texts.select(F.struct(*_ID).alias("id"), F.col("t").alias("t1")), texts.select(F.struct(*_ID).alias("early"), F.col("t").alias("t2"))
    checked = pairs.join(mine, "id").join(theirs, "early").where(F.expr(one_edit()))
    return checked.select("id.*").distinct()


def kept_lines(docs: DataFrame, min_chars: int = MIN_CHARS, near: bool = True, near_chars: int = NEAR_CHARS) -> DataFrame:
    """Per document (__d, __h) the places of its lines that stay, of those long enough to count."""
    firsts = cut(distinct_lines(lines_of(docs, min_chars), near_chars))
    stay = firsts.select(*_ID)
    if near:
        stay = stay.join(near_lines(docs, firsts), list(_ID), "left_anti")
    return stay.groupBy("__d", "__h").agg(F.collect_list("__p").alias("__stay"))


def dedup_lines(docs: DataFrame, min_chars: int = MIN_CHARS, near: bool = True, stats: bool = False, near_chars: int = NEAR_CHARS) -> DataFrame:
    """The documents with repeated lines of ``min_chars`` and near-repeated ones of ``near_chars`` taken out; with ``stats`` also n_lines and n_removed."""
    kept = kept_lines(docs, min_chars, near, near_chars)
    named = docs.withColumns({"__d": F.expr(_D), "__h": F.expr("xxhash64(text)")})
    joined = named.join(kept, ["__d", "__h"], "left").withColumn("__ls", F.split(F.col("text").cast("string"), "\n", -1))
    stays = f"filter(__ls, (x, i) -> char_length(trim(x)) < {min_chars} OR array_contains(__stay, i))"
    joined = joined.withColumn("__keep", F.expr(f"CASE WHEN __stay IS NULL THEN filter(__ls, x -> char_length(trim(x)) < {min_chars}) ELSE {stays} END"))
    out = {"text": F.array_join("__keep", "\n")}
    if "n_chars" in docs.columns:
        out["n_chars"] = F.when(F.size("__keep") == F.size("__ls"), F.col("n_chars")).otherwise(F.char_length(F.array_join("__keep", "\n"))).cast(docs.schema["n_chars"].dataType)
    columns = [out[c].alias(c) if c in out else F.col(c) for c in docs.columns]
    if stats:
        columns += [F.greatest(F.size("__ls"), F.lit(0)).cast("long").alias("n_lines"), F.greatest(F.size("__ls") - F.size("__keep"), F.lit(0)).cast("long").alias("n_removed")]
    return joined.select(*columns)


def op1_line_dedup(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return dedup_lines(docs, stats=True).select("doc_id", "n_lines", "n_removed", F.sha2("text", 256).alias("text_sha256"), "text")


ORACLE_SQL = f"""
WITH l AS (SELECT doc_id, unnest(string_split(text, chr(10))) AS raw, generate_subscripts(string_split(text, chr(10)), 1) AS p FROM documents),
c AS (SELECT doc_id, p, trim(raw, ' ') AS t FROM l WHERE length(trim(raw, ' ')) >= {MIN_CHARS}),
f AS (SELECT t, length(t) AS n, min((doc_id, p)) AS id FROM c GROUP BY t),
h AS (SELECT *, CASE WHEN n % 2 = 0 THEN n // 2 ELSE (n - 1) // 2 END AS q FROM f WHERE n >= {NEAR_CHARS}),
k AS (SELECT id, t, n, m, 'a' || left(t, m // 2) AS key FROM h, unnest([n, n + 1, n - 1]) AS u(m)
      UNION ALL SELECT id, t, n, m, 'z' || right(t, m // 2 - 1) FROM h, unnest([n, n + 1, n - 1]) AS u(m)),
pairs AS (SELECT DISTINCT a.id, a.t AS t1, b.t AS t2 FROM k a JOIN k b ON a.key = b.key AND a.m = b.m AND b.id < a.id AND abs(a.n - b.n) <= 1),
near AS (SELECT DISTINCT id FROM pairs WHERE CASE
    WHEN length(t1) = length(t2) THEN len(list_filter(range(1, length(t1) + 1), lambda i: t1[i] <> t2[i])) = 1
    ELSE len(list_filter(range(1, greatest(length(t1), length(t2)) + 1), lambda i:
        CASE WHEN length(t1) > length(t2) THEN left(t1, i - 1) || substr(t1, i + 1) = t2 ELSE left(t2, i - 1) || substr(t2, i + 1) = t1 END)) > 0 END),
stay AS (SELECT id FROM f WHERE id NOT IN (SELECT id FROM near)),
kept AS (SELECT l.doc_id, count(*) AS n_kept, string_agg(raw, chr(10) ORDER BY p) AS text FROM l
         WHERE length(trim(raw, ' ')) < {MIN_CHARS} OR (doc_id, p) IN (SELECT id FROM stay) GROUP BY l.doc_id)
SELECT d.doc_id, coalesce(len(string_split(d.text, chr(10))), 0)::BIGINT AS n_lines,
       (coalesce(len(string_split(d.text, chr(10))), 0) - coalesce(n_kept, 0))::BIGINT AS n_removed,
       sha256(coalesce(kept.text, CASE WHEN d.text IS NOT NULL THEN '' END)) AS text_sha256, coalesce(kept.text, CASE WHEN d.text IS NOT NULL THEN '' END) AS text
FROM documents d LEFT JOIN kept USING (doc_id)
"""
