"""Document fingerprints by context-triggered piecewise hashing.

A hash of each 7-byte window triggers piece ends: with block size 3 * 2**k
where the hash plus one is a multiple of it, so the ends of a larger block
size are among those of a smaller one. Each piece gives one of 64 symbols. A
fingerprint holds the block size and the signatures at that size, twice and
four times it; two fingerprints are compared by edit distance at the smallest
block size that both have, and are unlike where they have none in common.

All texts of a chunk lie in one buffer; window hashes, piece ends, piece
hashes and the bit-parallel edit distance are array operations over it.

Defined results: null and empty texts have the fingerprint ``3:::`` and are
like each other; documents are ordered by doc_id (nulls first), then by text;
of a single document the next one is itself; other columns are not read.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from xform_search.llm.textkit import _MIX, columns, cut, freed, inverse_powers, pieces, powers, texts_of

WINDOW, LONGEST, LEAST = 7, 64, 32
LEVELS = 3
SYMBOLS = np.frombuffer(b"ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/", np.uint8)
_STIR = np.uint64(0xD6E8FEB86659FD93)
_TOP = 40


def signatures(texts: list[bytes]) -> tuple[np.ndarray, list[list[bytes]]]:
    """Block exponent of each text, and its signatures at LEVELS successive exponents."""
    size = np.fromiter(map(len, texts), np.int64, len(texts))
    gap = b"\0" * WINDOW
    buf = np.frombuffer(gap + gap.join(texts) + gap, np.uint8)
    start = WINDOW + np.cumsum(size + WINDOW) - (size + WINDOW)
    n = len(buf)
    w = buf.astype(np.uint64)
    for back, shift in ((1, 8), (2, 16), (3, 24)):
        moved = w[:-back] << np.uint64(shift)
        w[back:] |= moved
    trigger = ((w * _STIR) >> np.uint64(24)) + np.uint64(1)
    at = np.flatnonzero(trigger % np.uint64(3) == 0)
    owner = np.searchsorted(start, at, "right") - 1
    inside = (owner >= 0) & (at < start[owner] + size[owner])
    at, owner = at[inside], owner[inside]
    value = trigger[at]
    level = np.minimum(np.log2((value & (~value + np.uint64(1))).astype(np.float64)).astype(np.int64), _TOP - 1)
    per = np.bincount(owner * _TOP + level, minlength=len(texts) * _TOP).reshape(len(texts), _TOP)
    ends_at = np.cumsum(per[:, ::-1], axis=1)[:, ::-1]  # ends at exponent k or above
    k = np.zeros(len(texts), np.int64)
    for e in range(_TOP - LEVELS - 1):
        k[(3 << e) * LONGEST < size] = e + 1
    rows = np.arange(len(texts))
    while True:
        sparse = (k > 0) & (ends_at[rows, k] + 1 < LEAST)
        if not sparse.any():
            break
        k[sparse] -= 1
    total = np.empty(n + 1, np.uint64)
    total[0] = 0
    np.cumsum(_MIX[buf] * powers(n), out=total[1:])
    inverse = inverse_powers(n)
    out = [[] for _ in texts]
    for step in range(LEVELS):
        own = level >= (k + step)[owner]
        end, text = at[own] + 1, owner[own]
        first = np.searchsorted(text, rows)
        nth = np.arange(len(text)) - first[text]
        keep = (nth < LONGEST - 1) & (end < start[text] + size[text])
        end, text = np.concatenate((end[keep], (start + size)[size > 0])), np.concatenate((text[keep], rows[size > 0]))
        order = np.lexsort((end, text))
        end, text = end[order], text[order]
        lead = np.diff(text, prepend=-1) != 0
        begin = np.where(lead, start[text], np.concatenate(([0], end[:-1])) if len(end) else end)
        hashed = (total[end] - total[begin]) * inverse[begin]
        hashed ^= hashed >> np.uint64(29)
        raw = SYMBOLS[((hashed * _STIR) >> np.uint64(58)).astype(np.int64)].tobytes()
        edge = np.searchsorted(text, np.arange(len(texts) + 1)).tolist()
        for i in range(len(texts)):
            out[i].append(raw[edge[i] : edge[i + 1]])
    return k, out


def distances(pairs: list[tuple[bytes, bytes]]) -> np.ndarray:
    """Edit distances of many pairs of at most 64 symbols, bit-parallel."""
    n = len(pairs)
    left, right = (np.fromiter((len(p[s]) for p in pairs), np.int64, n) for s in (0, 1))
    a, b = (np.frombuffer(b"".join(p[s].ljust(LONGEST, b"\0") for p in pairs), np.uint8).reshape(n, LONGEST) for s in (0, 1))
    code = np.zeros(256, np.int64)
    code[SYMBOLS] = np.arange(64)
    rows, one = np.arange(n), np.uint64(1)
    equal = np.zeros((n, 64), np.uint64)
    for j in range(int(left.max(initial=0))):
        live = np.flatnonzero(j < left)
        equal[live, code[a[live, j]]] |= one << np.uint64(j)
    plus, minus, score = np.full(n, ~np.uint64(0)), np.zeros(n, np.uint64), left.copy()
    last = one << np.maximum(left - 1, 0).astype(np.uint64)
    for j in range(int(right.max(initial=0))):
        eq = equal[rows, code[b[:, j]]]
        xv = eq | minus
        xh = (((eq & plus) + plus) ^ plus) | eq
        ph, mh = minus | ~(xh | plus), plus & xh
        live = j < right
        score += live & ((ph & last) != 0)
        score -= live & ((mh & last) != 0)
        ph, mh = (ph << one) | one, mh << one
        plus, minus = np.where(live, mh | ~(xv | ph), plus), np.where(live, ph & xv, minus)
    return np.where(left == 0, right, score)


def likeness(pairs: list[tuple[tuple[int, list[bytes]], tuple[int, list[bytes]]]]) -> list[float]:
    """0 to 1 for each pair of (exponent, signatures)."""
    both, known = [], []
    for (k, a), (m, b) in pairs:
        common = max(k, m)
        known.append(common < min(k, m) + LEVELS)
        both.append((a[common - k], b[common - m]) if known[-1] else (b"", b""))
    d = distances(both) if both else []
    return [(1.0 - int(x) / max(len(a), len(b), 1)) if ok else 0.0 for x, (a, b), ok in zip(d, both, known, strict=True)]


def shown(k: int, parts: list[bytes]) -> str:
    return ":".join([str(3 << int(k)), *(p.decode() for p in parts)])


def edited(text: str, following: str) -> str:
    half = len(text) // 2
    return text[: len(text) - half] + following[:half]


def judged(texts: list[str], following: list[str]) -> dict[str, list]:
    """The fingerprint columns of texts whose next texts are known."""
    changed = [edited(t, f) for t, f in zip(texts, following, strict=True)]
    raw = [x.encode("utf-8", "surrogatepass") for x in changed]
    n = len(texts)
    k, parts = signatures([*(t.encode("utf-8", "surrogatepass") for t in [*texts, *following[-1:]]), *raw])
    both = list(zip(k.tolist(), parts, strict=True))
    own, after, new = both[:n], both[1 : n + 1], both[n + 1 :]
    return {
        "n_chars": [len(t) for t in texts],
        "edited_sha256": [hashlib.sha256(x).hexdigest() for x in raw],
        "fingerprint": [shown(*x) for x in own],
        "edited_fingerprint": [shown(*x) for x in new],
        "near_edited": likeness(list(zip(own, new, strict=True))),
        "near_next": likeness(list(zip(own, after, strict=True))),
    }


FIELDS = [("doc_id", pa.int64()), ("n_chars", pa.int64()), ("edited_sha256", pa.string()), ("fingerprint", pa.string()), ("edited_fingerprint", pa.string()), ("near_edited", pa.float64()), ("near_next", pa.float64())]
SCHEMA = pa.schema(FIELDS)
DDL = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"
OPEN = ("part", pa.int32()), ("role", pa.string()), ("text", pa.string())


def fingerprint_with_next(docs: DataFrame) -> DataFrame:
    """Fingerprints of each document and of its text edited with the next document's.

    One range shuffle orders the documents; a task holds a chunk and the row
    after it. The last row of a partition waits for the first of the next one:
    two rows for each partition are kept with their texts and joined by
    partition number.
    """
    spark = docs.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    ordered = docs.repartitionByRange(parts, "doc_id").sortWithinPartitions("doc_id", "text").withColumn("part", F.spark_partition_id())
    schema = pa.schema([*FIELDS, *OPEN])

    def run(batches):
        ids, texts, part, begun = [], [], None, False
        blank = {f.name: None for f in schema}
        for piece in pieces(batches):
            ids += piece.column("doc_id").to_pylist()
            texts += texts_of(piece)
            part = piece.column("part")[0].as_py()
            if not begun:
                begun = True
                yield columns(schema, {k: [v] for k, v in (blank | {"doc_id": ids[0], "part": part, "role": "first", "text": texts[0]}).items()})
            n = len(ids) - 1
            if n:
                done = judged(texts[:-1], texts[1:]) | {"doc_id": ids[:-1], "part": [part] * n, "role": ["done"] * n, "text": [None] * n}
                yield columns(schema, done)
                ids, texts = ids[-1:], texts[-1:]
        if begun:
            yield columns(schema, {k: [v] for k, v in (blank | {"doc_id": ids[0], "part": part, "role": "last", "text": texts[0]}).items()})

    rows = cut(ordered.mapInArrow(freed(run), DDL + ", part int, role string, text string"))
    ends = rows.where("role <> 'done'")
    # partition numbers only: at most as many rows as partitions
    numbers = ends.where("role = 'first'").select("part")
    after = numbers.select("part", F.coalesce(F.lead("part").over(Window.orderBy("part")), F.min("part").over(Window.partitionBy())).alias("next_part"))
    heads = ends.where("role = 'first'").select(F.col("part").alias("next_part"), F.col("text").alias("following"))
    waiting = ends.where("role = 'last'").select("doc_id", "text", "part").join(after, "part").join(heads, "next_part").select("doc_id", "text", "following")

    def close(batches):
        for piece in pieces(batches):
            got = [judged([t], [f]) for t, f in zip(texts_of(piece), texts_of(piece, "following"), strict=True)]
            yield columns(SCHEMA, {"doc_id": piece.column("doc_id").to_pylist()} | {k: [g[k][0] for g in got] for k in SCHEMA.names[1:]})

    return rows.where("role = 'done'").select(*SCHEMA.names).unionByName(waiting.mapInArrow(freed(close), DDL))


def op8_document_fingerprints(spark, sf_dir: str) -> DataFrame:
    return fingerprint_with_next(spark.read.parquet(f"{sf_dir}/documents.parquet"))
