"""Benchmark decontamination with an FM-index per training shard.

Each task indexes its own texts. Words become symbols of the benchmark's
vocabulary; a stretch between words the benchmark never uses can only hold an
occurrence if it is at least as long as the shortest test phrase, so shorter
stretches are left out of the index without loss. All distinct test phrases
are searched backwards at once through the ranks of a wavelet matrix,
occurrences are located from sampled suffix positions, and overlapping
removal spans are merged.

Defined results: a null text has no words; an item or a text without words
matches nothing; repeated rows are each judged alone; an empty benchmark hits
nothing; further columns pass through ``decontaminate`` untouched.
"""

from __future__ import annotations

import hashlib
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from xform_search.llm.textkit import Words, columns, cut, freed, pieces, texts_of

WINDOW = 10
#: Benchmark text a block may hold; a larger benchmark is searched block by block.
BLOCK_BYTES = 16 << 20
#: A shard's index is built when it holds so many symbols, so many documents or so many bytes of kept text.
SHARD_SYMBOLS, SHARD_DOCS, SHARD_BYTES = 1 << 20, 50_000, 32 << 20
END, GAP = 0, 1


class WaveletMatrix:
    """Rank of any symbol in any prefix; one running count of ones for each bit of the alphabet."""

    def __init__(self, symbols: np.ndarray, alphabet: int):
        self.bits = list(range(max(1, int(alphabet - 1).bit_length()) - 1, -1, -1))
        self.ones, self.zeros = [], []
        for b in self.bits:
            bit = (symbols >> b) & 1
            self.ones.append(np.concatenate(([0], np.cumsum(bit))).astype(np.int32))
            self.zeros.append(int(len(symbols) - self.ones[-1][-1]))
            symbols = np.concatenate((symbols[bit == 0], symbols[bit == 1]))

    def rank(self, symbol: np.ndarray, *ends: np.ndarray) -> list[np.ndarray]:
        at = [np.zeros(len(symbol), np.int64), *ends]
        for b, ones, zeros in zip(self.bits, self.ones, self.zeros, strict=True):
            up = ((symbol >> b) & 1).astype(bool)
            for k, i in enumerate(at):
                above = ones[i]
                at[k] = np.where(up, zeros + above, i - above)
        return [i - at[0] for i in at[1:]]


def suffix_order(symbols: np.ndarray) -> np.ndarray:
    """Positions of the suffixes in order, by doubling the compared length."""
    n = len(symbols)
    rank = np.unique(symbols, return_inverse=True)[1].astype(np.int64)
    step = 1
    while True:
        ahead = np.zeros(n, np.int64)
        if step < n:
            ahead[:-step] = rank[step:] + 1
        key = rank * (n + 1) + ahead
        order = np.argsort(key, kind="stable")
        rank = np.empty(n, np.int64)
        rank[order] = np.concatenate(([0], np.cumsum(np.diff(key[order]) != 0)))
        if rank[order[-1]] == n - 1:
            return order
        step *= 2


class FMIndex:
    """Counts and locates phrases in a sequence that ends with one END symbol."""

    SAMPLE = 16

    def __init__(self, symbols: np.ndarray, alphabet: int):
        order = suffix_order(symbols)
        self.last = symbols[order - 1]
        self.before = np.concatenate(([0], np.cumsum(np.bincount(symbols, minlength=alphabet))))
        self.tree = WaveletMatrix(self.last, alphabet)
        self.sampled = order % self.SAMPLE == 0
        self.slot = np.cumsum(self.sampled) - 1
        self.position = order[self.sampled]
        self.n = len(symbols)

    def search(self, phrases: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """For right-aligned phrases, the range of suffixes that start with each."""
        low, high = np.zeros(len(phrases), np.int64), np.full(len(phrases), self.n, np.int64)
        for step in range(1, phrases.shape[1] + 1):
            live = np.flatnonzero((sizes >= step) & (low < high))
            if not len(live):
                break
            symbol = phrases[live, -step]
            a, b = self.tree.rank(symbol, low[live], high[live])
            low[live], high[live] = self.before[symbol] + a, self.before[symbol] + b
        return low, high

    def locate(self, rows: np.ndarray) -> np.ndarray:
        """Where these suffixes start: walk back to the next sampled one."""
        rows, out, steps = rows.copy(), np.empty(len(rows), np.int64), 0
        open_ = np.arange(len(rows))
        while len(open_):
            hit = self.sampled[rows[open_]]
            out[open_[hit]] = self.position[self.slot[rows[open_[hit]]]] + steps
            open_ = open_[~hit]
            symbol = self.last[rows[open_]]
            rows[open_] = self.before[symbol] + self.tree.rank(symbol, rows[open_])[0]
            steps += 1
        return out


class Phrases:
    """Distinct windows of a benchmark block over its own vocabulary, and the items that hold each."""

    def __init__(self, items: list[tuple], window: int = WINDOW):
        texts = Words([t or "" for _, t in items])
        hashes = texts.hashes()
        self.vocabulary, symbol = np.unique(hashes, return_inverse=True)
        symbol = symbol + 2
        self.alphabet = len(self.vocabulary) + 2
        found: dict[tuple, set[str]] = {}
        for k, (item, _) in enumerate(items):
            own = symbol[texts.first[k] : texts.first[k + 1]].tolist()
            for at in range(max(1, len(own) - window + 1) if own else 0):
                found.setdefault(tuple(own[at : at + window]), set()).add(str(item))
        self.items = [sorted(x) for x in found.values()]
        self.sizes = np.array([len(x) for x in found], np.int64)
        self.shortest = int(self.sizes.min()) if len(self.sizes) else 0
        self.windows = np.zeros((len(found), window), np.int64)
        for k, x in enumerate(found):
            self.windows[k, window - len(x) :] = x

    def symbols(self, words: Words) -> np.ndarray:
        hashes = words.hashes()
        if not len(self.vocabulary):
            return np.zeros(len(hashes), np.int64)
        at = np.minimum(np.searchsorted(self.vocabulary, hashes), len(self.vocabulary) - 1)
        return np.where(self.vocabulary[at] == hashes, at + 2, 0)


class Shard:
    """Stretches of known words of the documents seen so far, with the way back to document and word."""

    def __init__(self, phrases: Phrases):
        self.phrases = phrases
        self.clear()

    def clear(self):
        self.parts, self.doc, self.word, self.size = [], [], [], 0

    def add(self, words: Words, base: int) -> np.ndarray:
        """Takes in the chunk's stretches; says which of its texts have any."""
        symbol, shortest = self.phrases.symbols(words), self.phrases.shortest
        has = np.zeros(len(words.counts), bool)
        if not shortest or not len(symbol):
            return has
        owner = np.repeat(np.arange(len(words.counts)), words.counts)
        known = symbol > 0
        # a stretch ends at an unknown word and at the end of a text
        fresh = known.copy()
        fresh[1:] &= ~known[:-1] | (owner[1:] != owner[:-1])
        begin = np.flatnonzero(fresh)
        if not len(begin):
            return has
        run = np.cumsum(fresh) - 1
        length = np.bincount(run[known], minlength=len(begin))
        keep = known & (length[np.maximum(run, 0)] >= shortest)
        at = np.flatnonzero(keep)
        if not len(at):
            return has
        lead = np.flatnonzero(np.diff(run[at], prepend=-1))
        self.parts.append(np.insert(symbol[at], lead, GAP))
        self.doc.append(np.insert(owner[at] + base, lead, -1))
        self.word.append(np.insert(at - words.first[owner[at]], lead, -1))
        self.size += len(self.parts[-1])
        has[owner[at]] = True
        return has

    def hits(self) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(document, word) of every hit word, and (document, window) of every match; both distinct."""
        none = np.zeros(0, np.int64)
        if not self.parts:
            return none, none, none, none
        p = self.phrases
        text = np.concatenate([*self.parts, [END]])
        doc, word = np.concatenate(self.doc), np.concatenate(self.word)
        index = FMIndex(text, p.alphabet)
        low, high = index.search(p.windows, p.sizes)
        found = np.maximum(high - low, 0)
        window = np.repeat(np.arange(len(found)), found)
        rows = np.repeat(low, found) + np.arange(found.sum()) - np.repeat(np.cumsum(found) - found, found)
        at = index.locate(rows)
        cover = np.zeros(len(text) + 1, np.int64)
        np.add.at(cover, at, 1)
        np.add.at(cover, at + p.sizes[window], -1)
        hit = np.flatnonzero(np.cumsum(cover)[: len(doc)] > 0)
        pair = np.unique(doc[at] * len(p.sizes) + window) if len(at) else none
        return doc[hit], word[hit], pair // max(1, len(p.sizes)), pair % max(1, len(p.sizes))


def merged(word: np.ndarray) -> list[tuple[int, int]]:
    """Runs of neighbouring words as [first, last + 1)."""
    if not len(word):
        return []
    gap = np.flatnonzero(np.diff(word) > 1)
    return list(zip(word[np.concatenate(([0], gap + 1))].tolist(), (word[np.concatenate((gap, [len(word) - 1]))] + 1).tolist(), strict=True))


def scan(batches, phrases: Phrases, keys: tuple[str, ...] = ()):
    """Yields (rows, spans, items, counts) for each finished shard; rows are record batches, with only the key columns where keys are named."""
    shard, rows, counts, held, kept = Shard(phrases), [], [], 0, 0

    def flush():
        doc, word, match, window = shard.hits()
        n = len(counts)
        edge, edge2 = np.searchsorted(doc, np.arange(n + 1)), np.searchsorted(match, np.arange(n + 1))
        spans = [merged(word[edge[k] : edge[k + 1]]) for k in range(n)]
        items = [sorted({i for w in window[edge2[k] : edge2[k + 1]].tolist() for i in phrases.items[w]}) for k in range(n)]
        out = (list(rows), spans, items, list(counts))
        shard.clear()
        rows.clear()
        counts.clear()
        return out

    for piece in pieces(batches):
        words = Words(texts_of(piece))
        shard.add(words, len(counts))
        rows.append(piece.select(list(keys)) if keys else piece)
        counts.extend(words.counts.tolist())
        held += 0 if keys else piece.nbytes
        if shard.size >= SHARD_SYMBOLS or len(counts) >= SHARD_DOCS or held >= SHARD_BYTES:
            held = 0
            yield flush()
    if counts:
        yield flush()


def blocks(benchmark: DataFrame, limit: int = BLOCK_BYTES):
    """The benchmark in blocks of bounded text: one block, unless it is larger than a block may be."""
    items = benchmark.select("item_id", "text")
    total = items.agg(F.sum(F.octet_length("text")).alias("b")).first()["b"] or 0
    parts = 1 + int(total) // limit
    for k in range(parts):
        block = items if parts == 1 else items.where(F.pmod(F.xxhash64("item_id"), F.lit(parts)) == k)
        yield [(r["item_id"], r["text"]) for r in block.orderBy("item_id").toLocalIterator()]


SPANS = "doc_id long, n_words long, spans array<struct<first:long,last:long>>, items array<string>"


def block_spans(docs: DataFrame, block: list[tuple], window: int, *keys: str) -> DataFrame:
    """Per document its keys (longs), words, merged spans and items of one block."""
    phrases = Phrases(block, window)
    schema = pa.schema([*[(k, pa.int64()) for k in keys], ("n_words", pa.int64()), ("spans", pa.list_(pa.struct([("first", pa.int64()), ("last", pa.int64())]))), ("items", pa.list_(pa.string()))])

    def run(batches):
        for rows, spans, items, counts in scan(batches, phrases, keys):
            own = {k: [i for r in rows for i in r.column(k).to_pylist()] for k in keys}
            yield columns(schema, own | {"n_words": counts, "spans": [[{"first": a, "last": b} for a, b in s] for s in spans], "items": items})

    return docs.select(*keys, "text").mapInArrow(freed(run), ", ".join([*[f"{k} long" for k in keys], *SPANS.split(", ")[1:]]))


def merged_spans(docs: DataFrame, benchmark_blocks, window: int) -> DataFrame:
    """__row, n_words, spans and items over all blocks, each found on the untouched texts (columns __row and text)."""
    out = None
    for block in benchmark_blocks:
        own = cut(block_spans(docs, block, window, "__row"))
        out = own if out is None else out.unionByName(own)
    # the blocks' spans of one row: an array of a document's own size
    grouped = out.groupBy("__row").agg(
        F.max("n_words").alias("n_words"),
        F.array_sort(F.flatten(F.collect_list("spans"))).alias("s"),
        F.array_sort(F.array_distinct(F.flatten(F.collect_list("items")))).alias("items"),
    )
    empty = F.array().cast("array<struct<first:bigint,last:bigint>>")
    joined = F.aggregate(
        "s", empty,
        lambda acc, x: F.when((F.size(acc) > 0) & (F.element_at(acc, -1)["last"] >= x["first"]), F.concat(F.slice(acc, 1, F.size(acc) - 1), F.array(F.struct(F.element_at(acc, -1)["first"].alias("first"), F.greatest(F.element_at(acc, -1)["last"], x["last"]).alias("last"))))).otherwise(F.concat(acc, F.array(x))),
    )
    return grouped.select("__row", "n_words", joined.alias("spans"), "items")


def numbered(docs: DataFrame) -> DataFrame:
    """The rows with a number each, written, so that every block sees the same numbers."""
    return cut(docs.withColumn("__row", F.monotonically_increasing_id()))


def contamination_spans(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW) -> DataFrame:
    """One row per document: its words, the merged word spans to remove ([first, last)), and the items found."""
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    parts = blocks(benchmark)
    first, second = next(parts), next(parts, None)
    if second is None:
        return block_spans(docs, first, window, "doc_id")
    rows = numbered(docs)
    found = merged_spans(rows, chain([first, second], parts), window)
    return rows.select("__row", "doc_id").join(found, "__row").select("doc_id", "n_words", "spans", "items")


def decontaminate(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW) -> DataFrame:
    """The documents without the text of the merged spans of all items; ``n_chars`` follows where it is a column. Nulls stay."""
    parts = blocks(benchmark)
    first, second = next(parts), next(parts, None)
    if second is None:
        phrases = Phrases(first, window)

        def run(batches):
            for rows, spans, _, _ in scan(batches, phrases):
                at = 0
                for piece in rows:
                    own = spans[at : at + piece.num_rows]
                    at += piece.num_rows
                    yield without(piece, own) if any(own) else piece

        return docs.mapInArrow(freed(run), docs.schema)
    names, rows = docs.columns, numbered(docs)
    found = merged_spans(rows, chain([first, second], parts), window).where("size(spans) > 0").select("__row", F.col("spans").alias("__spans"))

    def cut_once(batches):
        for piece in pieces(batches):
            own = [[(x["first"], x["last"]) for x in s or ()] for s in piece.column("__spans").to_pylist()]
            yield without(piece.select(names), own)

    return rows.join(found, "__row", "left").select(*names, "__spans").mapInArrow(freed(cut_once), docs.schema)


def without(piece, spans) -> pa.RecordBatch:
    texts = piece.column("text").to_pylist()
    sizes = {}
    for k, own in enumerate(spans):
        if own:
            raw, words = texts[k].encode(), Words([texts[k]])
            out, at = [], 0
            for a, b in own:
                out.append(raw[at : int(words.starts[a])])
                at = int(words.ends[b - 1])
            texts[k] = b"".join([*out, raw[at:]]).decode()
            sizes[k] = len(texts[k])
    names = piece.schema.names
    arrays = list(piece.columns)
    arrays[names.index("text")] = pa.array(texts, piece.schema.field("text").type)
    if "n_chars" in names:
        old = piece.column("n_chars").to_pylist()
        arrays[names.index("n_chars")] = pa.array([sizes.get(k, x) for k, x in enumerate(old)], piece.schema.field("n_chars").type)
    return pa.RecordBatch.from_arrays(arrays, schema=piece.schema)


def digest(spans: DataFrame) -> DataFrame:
    """The columns of the contract, from the spans."""
    return spans.select(
        "doc_id",
        "n_words",
        F.aggregate("spans", F.lit(0).cast("long"), lambda acc, x: acc + x["last"] - x["first"]).alias("n_hit"),
        F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join("items", ","), 256).alias("items_sha256"),
        (F.size("spans") > 0).alias("contaminated"),
    )


def op10_benchmark_decontamination(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return digest(contamination_spans(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet")))


def sha(items: list[str]) -> str:
    return hashlib.sha256(",".join(items).encode()).hexdigest()
