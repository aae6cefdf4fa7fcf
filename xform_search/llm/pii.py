"""Personal data: exact base patterns, and a semi-Markov conditional random field for the rest.

The field scores whole candidate segments (up to ``MAX_TOKENS`` tokens with a
digit, an at sign or a long token among them) with features of the segment as
a whole: its shape, checksums, lengths and what stands before it. One dynamic
programme over the tokens chooses boundaries and types jointly, with label
transitions. It runs over the stretches around such tokens only; between them
no candidate exists, so leaving them out changes nothing. Base spans are fixed
points: the field labels what is left between them.

Weights are fitted by gradient ascent on the exact conditional likelihood of
generated sentences (seeded, a documented bound), since no table marks spans.

Defined results: a null or empty text has no spans; spans of one kind don't
overlap; repeated rows are each scanned; other columns are not read.
"""

from __future__ import annotations

import hashlib
import random
import re
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from xform_search.llm.textkit import columns, freed, pieces, texts_of

KINDS = ("email", "ip", "card", "phone", "secret", "iban")
#: An IBAN of 34 characters in groups of four has nine tokens.
MAX_TOKENS = 9
#: Generated sentences the field is fitted on, and passes over them.
SENTENCES, PASSES, SEED = 350, 4, 11

# The base patterns. A look-behind only skips starts within a run of digits, where a match cannot begin anew.
_DOMAIN = re.compile(r"@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_IP = re.compile(r"(?<![0-9])[0-9]+(?:\.[0-9]+)(?:\.[0-9]+)(?:\.[0-9]+)")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")


def luhn(digits: str) -> bool:
    total = 0
    for k, c in enumerate(reversed(digits)):
        x = ord(c) - 48
        total += x if k % 2 == 0 else (2 * x - 9 if x > 4 else 2 * x)
    return total % 10 == 0


def digits_of(text: str) -> str:
    return "".join(c for c in text if "0" <= c <= "9")


def emails(text: str) -> list[tuple[int, int]]:
    """The leftmost non-overlapping e-mail matches: from each at sign back over the run of local characters."""
    out, last = [], 0
    for m in _DOMAIN.finditer(text) if "@" in text else ():
        start = m.start()
        while start > last and text[start - 1] in _LOCAL:
            start -= 1
        if start < m.start():
            out.append((start, m.end()))
            last = m.end()
    return out


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """(kind, start, end) of the base patterns, by start, then kind."""
    out = [("email", a, b) for a, b in emails(text)]
    out += [("ip", *m.span()) for m in _IP.finditer(text) if all(len(p.lstrip("0")) < 4 and int(p) <= 255 for p in m.group().split("."))]
    for m in _CARD.finditer(text):
        if m.end() - m.start() >= 12 and 12 <= len(d := digits_of(m.group())) <= 19 and luhn(d):
            out.append(("card", *m.span()))
    if "+" in text:
        out += [("phone", *m.span()) for m in _PHONE.finditer(text) if 9 <= len(digits_of(m.group())) <= 15]
    return ordered(out)


def ordered(spans):
    return sorted(spans, key=lambda s: (s[1], KINDS.index(s[0]), s[2]))


# ---------------------------------------------------------------- the field

_TOKEN = re.compile(r"\S+")
#: A name that a value follows without a space; the value alone is the segment.
_NAME = re.compile(r"[A-Za-z_][\w.-]*=+")
#: What makes a token worth a candidate: a digit or an at sign within it.
_TRIGGER = re.compile(r"[0-9@]|\b(?:at|AT)\b(?=\W)")
_EDGE_LEFT, _EDGE_RIGHT = "\"'([{<,;:=|", "\"')]}>,;:.!?|*#$%&"
_CUES = {
    "secret": ("token", "secret", "password", "passwd", "key", "apikey", "api_key", "auth", "pwd"),
    "phone": ("tel", "phone", "call", "fon", "mobile", "fax", "ring", "telefon"),
    "email": ("mail", "e-mail", "email", "contact", "write"),
    "iban": ("iban", "account", "konto"),
    "card": ("card", "visa", "mastercard", "credit", "karte"),
    "ip": ("ip", "host", "server", "address", "addr"),
}
_CUE = {w: k for k, ws in _CUES.items() for w in ws}
_HEX = re.compile(r"[0-9a-fA-F]+\Z")
_IBAN = re.compile(r"[A-Z]{2}[0-9]{2}[A-Z0-9]{11,30}\Z")
_NATIONAL = re.compile(r"\(?[0-9]{3}\)?[ .-][0-9]{3}[ .-][0-9]{4}\Z")
_LOOSE_MAIL = re.compile(r"[\w.+-]+\s*(?:@|\(at\)|\[at\]| at )\s*[\w-]+(?:\.|\s*(?:\(dot\)|\[dot\])\s*)[a-z]{2,}\Z", re.I)
_V6 = re.compile(r"(?:[0-9a-fA-F]{1,4}:){3,7}[0-9a-fA-F]{1,4}\Z")


def iban_ok(text: str) -> bool:
    raw = text.replace(" ", "")
    if not _IBAN.match(raw):
        return False
    raw = raw[4:] + raw[:4]
    return int("".join(str(int(c, 36)) for c in raw)) % 97 == 1


@lru_cache(maxsize=1)
def feature_names() -> dict[str, int]:
    names = ["bias", "hex32", "hexmix", "iban", "national", "loosemail", "v6", "plus", "luhn", "notluhn", "quoted", "assigned", "alldigits", "dots3"]
    names += [f"tokens{k}" for k in range(1, MAX_TOKENS + 1)] + [f"digits{k}" for k in range(9)] + [f"letters{k}" for k in range(5)] + [f"cue_{k}" for k in KINDS] + [f"own_cue_{k}" for k in KINDS]
    return {n: k for k, n in enumerate(names)}


def features(span: str, before: str, count: int) -> list[int]:
    """Numbers of the features that hold of the whole segment; ``before`` is the text just in front of it."""
    at = feature_names()
    d = digits_of(span)
    letters = sum(c.isalpha() for c in span)
    out = [at["bias"], at[f"tokens{count}"], at[f"digits{min(8, len(d) // 2)}"], at[f"letters{min(4, (letters + 3) // 4)}"]]
    if len(span) >= 32 and _HEX.match(span):
        out.append(at["hex32"])
    elif len(span) >= 20 and " " not in span and d and letters and not span.isupper():
        out.append(at["hexmix"])
    if iban_ok(span):
        out.append(at["iban"])
    if _NATIONAL.match(span):
        out.append(at["national"])
    if _LOOSE_MAIL.match(span):
        out.append(at["loosemail"])
    if _V6.match(span):
        out.append(at["v6"])
    if span[0] == "+":
        out.append(at["plus"])
    if 12 <= len(d) <= 19 and not letters:
        out.append(at["luhn" if luhn(d) else "notluhn"])
    if len(d) == len(span):
        out.append(at["alldigits"])
    if span.count(".") == 3 and len(d) == len(span) - 3:
        out.append(at["dots3"])
    if before[-1:] in ('"', "'"):
        out.append(at["quoted"])
    bare = before.rstrip("\"' ")
    if bare[-1:] in ("=", ":"):
        out.append(at["assigned"])
    words = re.findall(r"[\w-]+", bare[-40:])
    if words and (cue := _CUE.get(words[-1].lower())):
        out.append(at[f"cue_{cue}"])
    if count > 1 and (own := _CUE.get(re.split(r"\W", span, maxsplit=1)[0].lower())):
        out.append(at[f"own_cue_{own}"])
    return out


def trimmed(text: str, start: int, end: int) -> tuple[int, int]:
    """The segment without a name it is assigned to and without punctuation at its ends."""
    if (name := _NAME.match(text, start, end)) and name.end() < end:
        start = name.end()
    while start < end and text[start] in _EDGE_LEFT and not (text[start] == "(" and ")" in text[start:end]):
        start += 1
    while end > start and text[end - 1] in _EDGE_RIGHT and not (text[end - 1] == ")" and "(" in text[start:end]):
        end -= 1
    return start, end


def segments(text: str, tokens: list[tuple[int, int]]) -> list[tuple[int, int, int, int, list[int]]]:
    """(first token, last token + 1, start, end, features) of every candidate."""
    out = []
    hot = [bool(_TRIGGER.search(text, a, b)) for a, b in tokens]
    for i in range(len(tokens)):
        for j in range(i + 1, min(i + MAX_TOKENS, len(tokens)) + 1):
            if "\n" in text[tokens[i][0] : tokens[j - 1][1]]:
                break
            if not any(hot[i:j]):
                continue
            start, end = trimmed(text, tokens[i][0], tokens[j - 1][1])
            if end - start >= 6:
                out.append((i, j, start, end, features(text[start:end], text[max(0, start - 48) : start], j - i)))
    return out


class Field:
    """Weights of the field: W[kind, feature] for segments, T[label, label] for neighbours (the last label is "outside")."""

    def __init__(self, weights: np.ndarray, transitions: np.ndarray):
        self.weights, self.transitions = weights, transitions

    def scores(self, segs) -> np.ndarray:
        return np.array([self.weights[:, f].sum(axis=1) for *_, f in segs]).reshape(len(segs), len(KINDS))

    def decode(self, text: str, tokens: list[tuple[int, int]]) -> list[tuple[str, int, int]]:
        """The best labelling's spans."""
        segs = segments(text, tokens)
        if not segs:
            return []
        score = self.scores(segs)
        if score.max() <= 0 and self.transitions.max() <= 0:
            return []
        ends: list[list[int]] = [[] for _ in range(len(tokens) + 1)]
        for k, s in enumerate(segs):
            ends[s[1]].append(k)
        n, out = len(KINDS), len(KINDS)
        best = np.full((len(tokens) + 1, n + 1), -np.inf)
        best[0, out] = 0.0
        back: list[dict[int, tuple[int, int, int]]] = [{} for _ in range(len(tokens) + 1)]
        for t in range(1, len(tokens) + 1):
            step = best[t - 1] + self.transitions[:, out]
            best[t, out], back[t][out] = step.max(), (t - 1, int(step.argmax()), -1)
            for k in ends[t]:
                reach = best[segs[k][0]][:, None] + self.transitions[:, :n] + score[k]
                top = reach.max(axis=0)
                for y in np.flatnonzero(top > best[t, :n]).tolist():
                    best[t, y], back[t][y] = top[y], (segs[k][0], int(reach[:, y].argmax()), k)
        t, y, spans = len(tokens), int(best[-1].argmax()), []
        while t > 0:
            before, label, k = back[t][y]
            if k >= 0:
                spans.append((KINDS[y], segs[k][2], segs[k][3]))
            t, y = before, label
        return spans[::-1]


def _log_sum(x, axis=None):
    m = np.max(x, axis=axis, keepdims=True)
    m = np.where(np.isfinite(m), m, 0.0)
    return np.squeeze(np.log(np.exp(x - m).sum(axis=axis, keepdims=True) + 1e-300) + m, axis=axis)


def ascend(field: Field, text: str, gold: list[tuple[str, int, int]], rate: float) -> None:
    """One step along the gradient of the sentence's log-likelihood, from forward and backward sums."""
    tokens = [m.span() for m in _TOKEN.finditer(text)]
    segs = segments(text, tokens)
    n, out, size = len(KINDS), len(KINDS), len(tokens)
    score, trans = field.scores(segs), field.transitions
    fore, rear = np.full((size + 1, n + 1), -np.inf), np.full((size + 1, n + 1), -np.inf)
    fore[0, out], rear[size] = 0.0, 0.0
    by_end: list[list[int]] = [[] for _ in range(size + 1)]
    by_start: list[list[int]] = [[] for _ in range(size + 1)]
    for k, s in enumerate(segs):
        by_end[s[1]].append(k)
        by_start[s[0]].append(k)
    for t in range(1, size + 1):
        fore[t, out] = _log_sum(fore[t - 1] + trans[:, out])
        parts = [_log_sum(fore[segs[k][0]][:, None] + trans[:, :n], axis=0) + score[k] for k in by_end[t]]
        if parts:
            fore[t, :n] = _log_sum(np.array(parts), axis=0)
    for t in range(size - 1, -1, -1):
        parts = [trans[:, out] + rear[t + 1, out]]
        for k in by_start[t]:
            parts.append(_log_sum(trans[:, :n] + (score[k] + rear[segs[k][1], :n])[None, :], axis=1))
        rear[t] = _log_sum(np.array(parts), axis=0)
    total = _log_sum(fore[size])
    grad_w, grad_t = np.zeros_like(field.weights), np.zeros_like(trans)
    truth = {(a, b): k for k, a, b in gold}
    labels = {}
    for k, (i, j, a, b, f) in enumerate(segs):
        joint = np.exp(fore[i][:, None] + trans[:, :n] + (score[k] + rear[j, :n])[None, :] - total)
        share = -joint.sum(axis=0)
        if (a, b) in truth:
            share[KINDS.index(truth[a, b])] += 1.0
            labels[i] = (j, KINDS.index(truth[a, b]))
        grad_w[:, f] += share[:, None]
        grad_t[:, :n] -= joint
    for t in range(size):
        grad_t[:, out] -= np.exp(fore[t] + trans[:, out] + rear[t + 1, out] - total)
    t, y = 0, out
    while t < size:
        t, z = labels.get(t, (t + 1, out))
        grad_t[y, z] += 1.0
        y = z
    field.weights += rate * (grad_w - 1e-3 * field.weights)
    field.transitions += rate * (grad_t - 1e-3 * trans)


def sentence(rng: random.Random) -> tuple[str, list[tuple[str, int, int]]]:
    """A generated sentence and its spans: words, entities in several spellings, and numbers that are none."""
    word = lambda: "".join(rng.choice(("the", "an", "er", "on", "re", "ein", "ou", "que", "ción", "st")) for _ in range(rng.randint(1, 3)))
    digits = lambda n: "".join(rng.choice("0123456789") for _ in range(n))
    text, spans = "", []
    for _ in range(rng.randint(3, 9)):
        text += word() + " "
        roll = rng.random()
        if roll < 0.12:
            text += rng.choice(("token = ", "api_key: ", "password=", "secret = ", "key = "))
            quote = rng.choice(('"', '"', "'", ""))
            value = "".join(rng.choice("0123456789abcdef") for _ in range(rng.choice((32, 40, 40, 64))))
            spans.append(("secret", len(text) + len(quote), len(text) + len(quote) + len(value)))
            text += quote + value + quote + " "
        elif roll < 0.2:
            value = rng.choice(("({}) {}-{}", "{}-{}-{}", "{}.{}.{}", "({}) {} {}")).format(digits(3), digits(3), digits(4))
            text += rng.choice(("", "tel ", "call ", "phone: "))
            spans.append(("phone", len(text), len(text) + len(value)))
            text += value + rng.choice((" ", ", ", ". "))
        elif roll < 0.27:
            value = word() + digits(2) + rng.choice((" (at) ", " [at] ")) + word() + ".com"
            value = value.replace("ó", "o")
            text += rng.choice(("", "mail ", "contact "))
            spans.append(("email", len(text), len(text) + len(value)))
            text += value + " "
        elif roll < 0.33:
            country, size = rng.choice((("DE", 18), ("DE", 18), ("FR", 23), ("IT", 23), ("PL", 24), ("PT", 21), ("MT", 27), ("LC", 28), ("XX", 30)))
            body = digits(size)
            check = 98 - int(body + "".join(str(int(c, 36)) for c in country) + "00") % 97
            value = f"{country}{check:02d}{body}"
            if rng.random() < 0.5:
                value = " ".join(value[k : k + 4] for k in range(0, len(value), 4))
            text += rng.choice(("", "IBAN "))
            spans.append(("iban", len(text), len(text) + len(value)))
            text += value + " "
        elif roll < 0.38:
            value = ":".join("".join(rng.choice("0123456789abcdef") for _ in range(4)) for _ in range(8))
            spans.append(("ip", len(text), len(text) + len(value)))
            text += value + " "
        elif roll < 0.75:
            value = rng.choice((digits(rng.randint(1, 6)), digits(rng.randint(7, 12)), digits(16), digits(4) + "-" + digits(2) + "-" + digits(2), digits(1) + "." + digits(1), "$" + digits(3), digits(2) + "%", word() + digits(2), "(" + digits(4) + ")", digits(3) + " " + digits(3), "v" + digits(1) + "." + digits(2) + "." + digits(1), digits(2) + ":" + digits(2), "".join(rng.choice("0123456789abcdef") for _ in range(8))))
            text += value + rng.choice((" ", ", ", ". ", " | "))
    return text, spans


@lru_cache(maxsize=1)
def fitted(sentences: int = SENTENCES, passes: int = PASSES, seed: int = SEED) -> Field:
    rng = random.Random(seed)
    field = Field(np.zeros((len(KINDS), len(feature_names()))), np.zeros((len(KINDS) + 1, len(KINDS) + 1)))
    data = [sentence(rng) for _ in range(sentences)]
    for k in range(passes):
        for text, spans in data:
            ascend(field, text, spans, 0.1 / (1 + k))
        rng.shuffle(data)
    return field


def added_spans(text: str, base: list[tuple[str, int, int]], field: Field) -> list[tuple[str, int, int]]:
    """What the field finds beside the base spans: what it finds in each stretch of a line between them."""
    out, at = [], 0
    for a, b in [*sorted((a, b) for _, a, b in base), (len(text), len(text))]:
        while at < a:
            end = text.find("\n", at, a)
            end = a if end < 0 else end
            if end - at >= 6:
                out += stretch_spans(text, at, end, field)
            at = end + 1 if end < a else a
        at = max(at, b)
    return out


def stretch_spans(text: str, low: int, high: int, field: Field) -> list[tuple[str, int, int]]:
    """The field's spans in a stretch, from windows of MAX_TOKENS tokens around every trigger; the outermost tokens of a window are in no candidate."""
    triggers = _TRIGGER.finditer(text, low, high)
    trigger = next(triggers, None)
    out: list[tuple[str, int, int]] = []
    if trigger is None:
        return out
    tokens: list[tuple[int, int]] = []
    since = None
    for m in _TOKEN.finditer(text, low, high):
        tokens.append(m.span())
        hot = False
        while trigger is not None and trigger.start() < m.end():
            hot, trigger = True, next(triggers, None)
        if hot:
            since = 0
        elif since is None:
            del tokens[:-MAX_TOKENS]
        else:
            since += 1
            if since == 2 * MAX_TOKENS:
                out += field.decode(text, tokens)
                tokens, since = tokens[-MAX_TOKENS:], None
        if trigger is None and since is None:
            break
    if since is not None:
        out += field.decode(text, tokens)
    return out


FOUND = "doc_id long, base array<struct<kind:string,start:long,end:long>>, added array<struct<kind:string,start:long,end:long>>"


def find_personal_data(docs: DataFrame, field: Field | None = None) -> DataFrame:
    """Per document the base spans and those the field adds, in code points."""
    field = field or fitted()
    span = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())]))
    schema = pa.schema([("doc_id", pa.int64()), ("base", span), ("added", span)])
    rows = lambda spans: [{"kind": k, "start": a, "end": b} for k, a, b in spans]

    def run(batches):
        for piece in pieces(batches):
            texts = texts_of(piece)
            base = [base_spans(t) for t in texts]
            added = [added_spans(t, b, field) for t, b in zip(texts, base, strict=True)]
            yield columns(schema, {"doc_id": piece.column("doc_id").to_pylist(), "base": [rows(x) for x in base], "added": [rows(x) for x in added]})

    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return own.mapInArrow(freed(run), FOUND)


def digest(found: DataFrame) -> DataFrame:
    """The columns of the contract; counts are of base spans."""
    count = lambda kind: F.size(F.filter("base", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")
    place = F.create_map(*[F.lit(x) for k, kind in enumerate(KINDS) for x in (kind, k)])
    keyed = F.array_sort(F.transform(F.concat("base", "added"), lambda s: F.struct(s["start"].alias("start"), F.element_at(place, s["kind"]).alias("k"), s["end"].alias("end"), s["kind"].alias("kind"))))
    text = lambda spans: F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")
    return found.select("doc_id", *map(count, KINDS[:4]), F.sha2(text("base"), 256).alias("base_sha256"), text(keyed).alias("spans"), F.size("added").cast("long").alias("n_added"))


def op9_personal_data(spark, sf_dir: str) -> DataFrame:
    return digest(find_personal_data(spark.read.parquet(f"{sf_dir}/documents.parquet")))


def sha(spans: list[tuple[str, int, int]]) -> str:
    return hashlib.sha256(",".join(f"{k}:{a}:{b}" for k, a, b in spans).encode()).hexdigest()
