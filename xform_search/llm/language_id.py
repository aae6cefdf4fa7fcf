"""Language identification by compression.

Each language has a raw-content zstandard dictionary made of pieces of its own
labelled documents. A text (a to z and all beyond ASCII, lower-cased; all else a space) is encoded
in blocks against every dictionary; the language with the smallest total wins.
A prediction whose lead over the second is narrow is marked as rejected.

Fitting reads a bounded sample: of each language the ``SAMPLE`` labelled
documents with the lowest hash of their id, a piece of each, at most
``DICTIONARY`` bytes in all. Prediction reads whole texts.

Defined results: a null text and one without a letter is ``und`` with score 0;
ties go to the language with more labelled documents, then by name, and are
rejected; without any labelled row all is ``und``; repeated rows are each
judged; other columns are not read.
"""

from __future__ import annotations

import math

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from xform_search.llm.textkit import columns, freed, pieces

SAMPLE, DICTIONARY, LEVEL, BLOCK = 512, 1 << 16, 6, 2048
#: Relative lead under which a prediction is rejected.
NARROW = 0.02
UNKNOWN = "und"
_KEEP = bytes(c if c >= 128 or 97 <= c <= 122 else 32 for c in range(256))


def has_letter(text: str) -> bool:
    """Is any character of a letter category (Lu, Ll, Lt, Lm, Lo)? Digits, fractions and number letters are not."""
    return text.isalpha() or any(map(str.isalpha, text))


def plain(text: str) -> bytes:
    """Lower-cased letters and all beyond ASCII, everything else one space."""
    return b" ".join(text.lower().encode("utf-8", "surrogatepass").translate(_KEEP).split())


def fit(labelled: DataFrame, sample: int = SAMPLE, size: int = DICTIONARY) -> list[tuple[str, bytes]]:
    """(language, dictionary), languages with more rows first. ``labelled``: doc_id, text, lang."""
    rows = labelled.where("lang IS NOT NULL AND text IS NOT NULL")
    counts = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    if not counts:
        return []
    # enough by hash to hold the sample; the lowest hashes of each language then
    share = F.create_map(*[x for lang, n in counts.items() for x in (F.lit(lang), F.lit(min(1.0, 4.0 * sample / n)))])
    hashed = rows.withColumn("h", F.xxhash64("doc_id")).where((F.pmod("h", F.lit(1 << 20)) / float(1 << 20)) < F.element_at(share, F.col("lang")))
    width = F.create_map(*[x for lang, n in counts.items() for x in (F.lit(lang), F.lit(int(min(size, max(300, 2 * size // min(n, sample))))))])
    piece = F.substr("text", F.floor(F.length("text") / 3).cast("int") + 1, F.element_at(width, F.col("lang")))
    some = hashed.select("lang", "h", piece.alias("piece")).distinct()
    some = some.withColumn("r", F.row_number().over(Window.partitionBy("lang").orderBy("h", "piece"))).where(F.col("r") <= sample)
    parts: dict[str, list[bytes]] = {}
    for r in some.orderBy("lang", "r").select("lang", "piece").toLocalIterator():
        parts.setdefault(r["lang"], []).append(plain(r["piece"]))
    order = sorted(parts, key=lambda x: (-counts[x], x))
    each = {x: max(1, size // len(parts[x])) for x in order}
    return [(x, b" ".join(p[: each[x]] for p in parts[x])[:size]) for x in order if any(parts[x])]


class Judge:
    """Encoders with the dictionaries loaded."""

    def __init__(self, model: list[tuple[str, bytes]]):
        self.names, self.encoders = [], []
        for name, raw in model:
            dictionary = zstandard.ZstdCompressionDict(raw, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
            dictionary.precompute_compress(level=LEVEL)
            self.names.append(name)
            self.encoders.append(zstandard.ZstdCompressor(level=LEVEL, dict_data=dictionary, write_content_size=False, write_checksum=False, write_dict_id=False))

    def sizes(self, text: str) -> list[int]:
        raw = plain(text)
        blocks = [raw[k : k + BLOCK] for k in range(0, len(raw), BLOCK)]
        return [sum(len(e.compress(b)) for b in blocks) for e in self.encoders]

    def judge(self, text: str | None) -> tuple[str, float, float, bool]:
        """Language, score, relative lead, and if the lead suffices."""
        if not text or not self.names or not has_letter(text):
            return UNKNOWN, 0.0, 0.0, False
        sizes = self.sizes(text)
        best = min(range(len(sizes)), key=sizes.__getitem__)
        rest = [x for k, x in enumerate(sizes) if k != best]
        lead = (min(rest) - sizes[best]) / max(1, min(rest)) if rest else 1.0
        score = 1.0 / sum(math.exp(-(x - sizes[best]) / 4.0) for x in sizes)
        return self.names[best], score, lead, lead >= NARROW


def identify(docs: DataFrame, model: list[tuple[str, bytes]]) -> DataFrame:
    """doc_id, lang_pred, score, lead and accepted (false where the lead is narrow) of every text."""
    schema = pa.schema([("doc_id", pa.int64()), ("lang_pred", pa.string()), ("score", pa.float64()), ("lead", pa.float64()), ("accepted", pa.bool_())])

    def run(batches):
        judge = Judge(model)
        for piece in pieces(batches):
            got = [judge.judge(t) for t in piece.column("text").to_pylist()]
            yield columns(schema, {"doc_id": piece.column("doc_id").to_pylist()} | {n: [g[k] for g in got] for k, n in enumerate(schema.names[1:])})

    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return own.mapInArrow(freed(run), "doc_id long, lang_pred string, score double, lead double, accepted boolean")


def held_out(modulus: int, remainder: int):
    return F.coalesce(F.crc32(F.col("doc_id").cast("string")) % modulus == remainder, F.lit(False))


def op3_language_id(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "lang")
    model = fit(docs.where(~held_out(4, 2)))
    return identify(docs.select("doc_id", "text"), model).withColumn("held_out", held_out(4, 2))
