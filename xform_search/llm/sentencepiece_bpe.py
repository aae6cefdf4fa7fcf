"""SentencePiece BPE encoding and decoding by vectorised merge rounds.

A text is cut where no vocabulary piece can reach across, and each distinct
stretch ("word") is encoded once. All new words of a chunk lie in one flat
symbol array; a round finds every word's lowest-ranked neighbouring pair
(segmented minimum), merges its leftmost occurrence in all words at once,
and compacts, until no word has a pair left. One merge a round for each word
is the library's own order, so the ids are exactly its ids. Words of more than
``LONG`` characters, where rounds would cost the square of the length, are
merged with a heap in the same order.

Defined results: null and empty texts have no ids and decode to an empty
text; characters outside the vocabulary become their UTF-8 bytes; repeated
rows are each encoded; other columns are not read.
"""

from __future__ import annotations

import heapq
import re
import struct
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from xform_search.llm.textkit import freed, pieces, texts_of

LONG = 256
#: Distinct words a worker remembers; beyond it the memory starts anew.
REMEMBERED = 400_000
#: Stretches whose places are held as numbers at a time.
AT_ONCE = 1 << 15
SPACE = "▁"
NORMAL, UNKNOWN, CONTROL, USER, UNUSED, BYTE = 1, 2, 3, 4, 5, 6
NONE = np.int64(1 << 40)


def fields(raw: bytes):
    """(number, value) of a protobuf message's fields."""
    at = 0

    def varint():
        nonlocal at
        value = shift = 0
        while True:
            b = raw[at]
            at += 1
            value |= (b & 127) << shift
            shift += 7
            if b < 128:
                return value

    while at < len(raw):
        tag = varint()
        kind = tag & 7
        if kind == 0:
            yield tag >> 3, varint()
        elif kind == 1:
            yield tag >> 3, raw[at : at + 8]
            at += 8
        elif kind == 5:
            yield tag >> 3, raw[at : at + 4]
            at += 4
        elif kind == 2:
            size = varint()
            yield tag >> 3, raw[at : at + size]
            at += size
        else:
            raise ValueError(f"wire type {kind} isn't known")


class BpeModel:
    """Pieces, merge table and byte table of a BPE model file with the identity normaliser."""

    def __init__(self, raw: bytes):
        self.raw = raw
        self.pieces, scores, kinds = [], [], []
        normal: dict[int, object] = {}
        trainer: dict[int, object] = {}
        for number, value in fields(raw):
            if number == 1:
                own = dict(fields(value))
                self.pieces.append(own[1].decode())
                scores.append(struct.unpack("<f", own[2])[0] if 2 in own else 0.0)
                kinds.append(own.get(3, NORMAL))
            elif number == 2:
                trainer = dict(fields(value))
            elif number == 3:
                normal = dict(fields(value))
        if trainer.get(3) != 2 or normal.get(2) or normal.get(3, 1) != 1 or normal.get(4, 1) or normal.get(5, 1) != 1 or {USER, UNUSED} & set(kinds):
            raise ValueError("only BPE models with identity normaliser, dummy prefix and kept spaces, without user-defined pieces, are supported")
        n = len(self.pieces)
        self.ids = {p: i for i, p in enumerate(self.pieces) if kinds[i] == NORMAL}
        single = sorted((ord(p), i) for p, i in self.ids.items() if len(p) == 1)
        self.chars = np.array([c for c, _ in single], np.int64)
        self.char_ids = np.array([i for _, i in single], np.int64)
        level = {s: k for k, s in enumerate(sorted({scores[i] for i in self.ids.values()}, reverse=True))}
        pairs = [(self.ids[p[:k]] * n + self.ids[p[k:]], i, level[scores[i]]) for p, i in self.ids.items() for k in range(1, len(p)) if p[:k] in self.ids and p[k:] in self.ids]
        pairs.sort()
        self.pair_keys, self.pair_ids, self.pair_ranks = (np.array(x, np.int64) for x in zip(*pairs, strict=True))
        self.n = n
        byte = {int(p[3:5], 16): i for i, p in enumerate(self.pieces) if kinds[i] == BYTE}
        if len(byte) != 256:
            raise ValueError("the model has no byte fallback")
        self.bytes = np.array([byte[b] for b in range(256)], np.int64)
        out = [bytes([int(p[3:5], 16)]) if k == BYTE else b"" if k == CONTROL else p.replace(SPACE, " ").encode() for p, k in zip(self.pieces, kinds, strict=True)]
        self.out = np.frombuffer(b"".join(out), np.uint8)
        self.out_sizes = np.array([len(x) for x in out], np.int64)
        self.out_starts = np.cumsum(self.out_sizes) - self.out_sizes
        longer = [p for p in self.ids if len(p) > 1]
        if any(re.search(f"[^{SPACE}]{SPACE}", p) for p in longer):
            self.cut = re.compile(r".+", re.S)
        elif any("\n" in p for p in longer):
            self.cut = re.compile(f"{SPACE}*[^{SPACE}]+|{SPACE}+")
        else:
            self.cut = re.compile(f"{SPACE}*[^{SPACE}\n]+|{SPACE}+|\n")

    def __reduce__(self):
        return BpeModel, (self.raw,)

    def lookup(self, left: np.ndarray, right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Rank and id of the merged piece; NONE where there is none. Symbols from n on are characters without a piece."""
        key = np.where((left < self.n) & (right < self.n), left * self.n + right, -1)
        at = np.minimum(np.searchsorted(self.pair_keys, key), len(self.pair_keys) - 1)
        good = self.pair_keys[at] == key
        return np.where(good, self.pair_ranks[at], NONE), np.where(good, self.pair_ids[at], -1)

    def symbols(self, text: str) -> np.ndarray:
        code = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.int64)
        at = np.minimum(np.searchsorted(self.chars, code), len(self.chars) - 1)
        return np.where(self.chars[at] == code, self.char_ids[at], self.n + code)

    def rounds(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """The symbols of all words after all merges, flat, and how many each word has."""
        size = np.array([len(w) for w in words], np.int64)
        symbol = self.symbols("".join(words))
        word = np.repeat(np.arange(len(words)), size)
        rank, into = self._pairs(symbol, word)
        done_symbols, done_words = [], []
        while len(symbol):
            lead = np.flatnonzero(np.diff(word, prepend=-1))
            least = np.minimum.reduceat(rank, lead)
            length = np.diff(np.append(lead, len(symbol)))
            open_ = np.repeat(least < NONE, length)
            if not open_.all():
                done_symbols.append(symbol[~open_])
                done_words.append(word[~open_])
                symbol, word, rank, into = symbol[open_], word[open_], rank[open_], into[open_]
                least, length = least[least < NONE], length[least < NONE]
                if not len(symbol):
                    break
            best = np.flatnonzero(rank == np.repeat(least, length))
            at = best[np.diff(word[best], prepend=-1) != 0]
            symbol[at] = into[at]
            keep = np.ones(len(symbol), bool)
            keep[at + 1] = False
            moved = at - np.arange(len(at))
            symbol, word, rank, into = symbol[keep], word[keep], rank[keep], into[keep]
            near = np.concatenate((moved, moved[moved > 0] - 1))
            near = near[near < len(symbol) - 1]
            rank[moved] = NONE
            a, b = self.lookup(symbol[near], symbol[near + 1])
            same = word[near] == word[near + 1]
            rank[near], into[near] = np.where(same, a, NONE), b
        symbol = np.concatenate(done_symbols) if done_symbols else symbol
        word = np.concatenate(done_words) if done_words else word
        return symbol[np.argsort(word, kind="stable")], np.bincount(word, minlength=len(words))

    def _pairs(self, symbol, word):
        rank, into = np.full(len(symbol), NONE), np.full(len(symbol), -1, np.int64)
        if len(symbol) > 1:
            a, b = self.lookup(symbol[:-1], symbol[1:])
            rank[:-1], into[:-1] = np.where(word[:-1] == word[1:], a, NONE), b
        return rank, into

    def heap(self, text: str) -> np.ndarray:
        """The same merges for one long word: a heap by rank and place, over a linked list."""
        symbol = self.symbols(text)
        a, b = self.lookup(symbol[:-1], symbol[1:])
        at = np.flatnonzero(a < NONE)
        table = dict(zip(self.pair_keys.tolist(), zip(self.pair_ranks.tolist(), self.pair_ids.tolist(), strict=True), strict=True))
        s, n = symbol.tolist(), len(symbol)
        queue = [(r, i, s[i], s[i + 1], t) for r, i, t in zip(a[at].tolist(), at.tolist(), b[at].tolist(), strict=True)]
        heapq.heapify(queue)
        after, prior = list(range(1, n + 1)), list(range(-1, n - 1))
        while queue:
            _, i, left, right, into = heapq.heappop(queue)
            j = after[i]
            if s[i] != left or j >= n or s[j] != right:
                continue
            s[i], s[j] = into, -1
            k = after[i] = after[j]
            if k < n:
                prior[k] = i
            for x, y in ((prior[i], i), (i, k)):
                if x >= 0 and y < n and s[x] < self.n and s[y] < self.n and (hit := table.get(s[x] * self.n + s[y])):
                    heapq.heappush(queue, (hit[0], x, s[x], s[y], hit[1]))
        return np.array([x for x in s if x >= 0], np.int64)

    def with_bytes(self, symbol: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Characters without a piece as the pieces of their bytes; size: symbols of each word, before and after."""
        lone = np.flatnonzero(symbol >= self.n)
        if not len(lone):
            return symbol, size
        kinds, which = np.unique(symbol[lone], return_inverse=True)
        raw = [np.frombuffer(chr(x - self.n).encode("utf-8", "surrogatepass"), np.uint8) for x in kinds.tolist()]
        wide = np.ones(len(symbol), np.int64)
        wide[lone] = np.array([len(x) for x in raw])[which]
        out = np.repeat(symbol, wide)
        first = np.cumsum(wide) - wide
        flat, sizes = self.bytes[np.concatenate(raw)], np.array([len(x) for x in raw])
        shift = first[lone]
        out[spread(np.arange(len(out)), shift, sizes[which])] = spread(flat, (np.cumsum(sizes) - sizes)[which], sizes[which])
        word = np.repeat(np.arange(len(size)), size)
        return out, np.bincount(word, weights=wide, minlength=len(size)).astype(np.int64)


class Encoder:
    """Encodes chunks of texts; remembers the ids of the words it has met."""

    def __init__(self, model: BpeModel):
        self.model = model
        self.forget()

    def forget(self):
        self.known: dict[str, int] = {}
        self.flat, self.used = np.zeros(1 << 16, np.int32), 0
        self.starts, self.sizes = np.zeros(0, np.int64), np.zeros(0, np.int64)

    def learn(self, words: list[str]):
        short, long_ = [w for w in words if len(w) <= LONG], [w for w in words if len(w) > LONG]
        parts = [self.model.rounds(short)] if short else []
        parts += [(x, np.array([len(x)])) for x in map(self.model.heap, long_)]
        ids, size = self.model.with_bytes(np.concatenate([x for x, _ in parts]), np.concatenate([x for _, x in parts]))
        if self.used + len(ids) > len(self.flat):
            self.flat = np.concatenate((self.flat, np.zeros(max(len(self.flat), len(ids)), np.int32)))
        self.flat[self.used : self.used + len(ids)] = ids
        self.known.update(zip([*short, *long_], range(len(self.known), len(self.known) + len(size)), strict=True))
        self.starts = np.concatenate((self.starts, self.used + np.cumsum(size) - size))
        self.sizes = np.concatenate((self.sizes, size))
        self.used += len(ids)

    def encode(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """All ids of the texts, flat, and where each text's ids start and end."""
        if len(self.known) > REMEMBERED or self.used > 16 * REMEMBERED:
            self.forget()
        cut = [self.model.cut.findall(SPACE + t.replace(" ", SPACE)) if t else [] for t in texts]
        fresh = set().union(*cut).difference(self.known) if cut else set()
        if fresh:
            self.learn(list(fresh))
        count = np.array([len(words) for words in cut], np.int64)
        index = np.fromiter(map(self.known.__getitem__, chain.from_iterable(cut)), np.int64, int(count.sum()))
        size, start = self.sizes[index], self.starts[index]
        ids = spread(self.flat, start, size)
        end = np.concatenate(([0], np.cumsum(size)))[np.concatenate(([0], np.cumsum(count)))]
        return ids, end

    def decode(self, ids: np.ndarray, ends: np.ndarray) -> list[bytes]:
        """The texts' bytes: the pieces' bytes, without the first space."""
        m = self.model
        size = m.out_sizes[ids]
        raw = spread(m.out, m.out_starts[ids], size).tobytes()
        edge = np.concatenate(([0], np.cumsum(size)))[ends].tolist()
        return [raw[a + (raw[a : a + 1] == b" ") : b] if b > a else b"" for a, b in zip(edge, edge[1:], strict=False)]


def spread(flat: np.ndarray, start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """The stretches flat[start : start + size], one after the other; places are worked out for ``AT_ONCE`` stretches at a time."""
    out, done = np.empty(int(size.sum()), flat.dtype), 0
    for k in range(0, len(start), AT_ONCE):
        own = size[k : k + AT_ONCE]
        end = np.cumsum(own)
        total = int(end[-1])
        out[done : done + total] = flat[np.repeat(start[k : k + AT_ONCE] - (end - own), own) + np.arange(total)]
        done += total
    return out


ENCODED = "doc_id long, ids array<int>, decoded string"


def encode_decode(docs: DataFrame, model_path: str) -> DataFrame:
    """doc_id, ids and the text decoded from the ids. The model file (below 1 MB as published) travels with the job."""
    with open(model_path, "rb") as file:
        model = BpeModel(file.read())

    def run(batches):
        encoder = Encoder(model)
        for piece in pieces(batches):
            ids, ends = encoder.encode(texts_of(piece))
            lists = pa.ListArray.from_arrays(pa.array(ends.astype(np.int32)), pa.array(ids.astype(np.int32)))
            decoded = pa.array(encoder.decode(ids, ends), pa.binary()).cast(pa.string())
            yield pa.RecordBatch.from_arrays([piece.column("doc_id"), lists, decoded], ["doc_id", "ids", "decoded"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(freed(run), ENCODED)


def default_model_path() -> str:
    from xform_search import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


def digest(encoded: DataFrame) -> DataFrame:
    return encoded.select(
        "doc_id",
        F.size("ids").cast("long").alias("n_tokens"),
        F.sha2(F.array_join(F.col("ids").cast("array<string>"), ","), 256).alias("ids_sha256"),
        F.sha2("decoded", 256).alias("decoded_sha256"),
    )


def op7_sentencepiece(spark, sf_dir: str) -> DataFrame:
    return digest(encode_decode(spark.read.parquet(f"{sf_dir}/documents.parquet"), default_model_path()))
