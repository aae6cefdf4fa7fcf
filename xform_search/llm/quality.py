"""Quality classifier: a sparse rule ensemble over text statistics.

Shallow boosted trees are grown on statistics of labelled texts; every path
from a root to a node becomes a rule (a conjunction of thresholds); lasso
logistic regression gives most rules weight zero; the rest compile into one
Spark column expression, so scoring stays in generated JVM code.

Fitting reads a bounded sample: the ``SAMPLE`` labelled rows with the lowest
hash of their id. Statistics and scores cover every whole text.

Defined results: null and empty texts have the statistics of an empty text and
a score like any other; a label that is null teaches nothing; of repeated
labels each counts; without labels, or with labels of one kind, the score is
that share for all (0.5 without any); other columns are not read, and of ``judge``'s
rows a column named ``score`` or ``predicted`` is replaced; names that begin
with two underscores are reserved.
"""

from __future__ import annotations

import re
from functools import reduce

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from xform_search.llm.textkit import give_back, tidy

SAMPLE, SEED = 12_000, 5
TREES, DEPTH, BINS, RATE = 24, 3, 24, 0.3
#: Predicted as good from this score on.
CUT = 0.3

# The statistics, as SQL over x (the text, null as empty) and n (its characters, at least 1).
_MARKS = {"bang": "!", "bar": "|", "hash": "#", "dollar": "$", "percent": "%", "star": "*", "and": "&", "stop": ".", "comma": ",", "space": " ", "line": "\\n", "quote": '"', "brace": "{", "less": "<", "slash": "/"}
STATISTICS = {
    "size": "ln(n)",
    **{f"share_{name}": f"(char_length(x) - char_length(replace(x, '{mark}', ''))) / n" for name, mark in _MARKS.items()},
    "share_upper": "regexp_count(x, '[A-Z]+') / n",
    "share_shout": "char_length(regexp_replace(x, '[^A-Z]+', '')) / n",
    "share_digit": "char_length(regexp_replace(x, '[^0-9]+', '')) / n",
    "share_wide": "(octet_length(x) - char_length(x)) / n",
    "word_length": "(char_length(x) - size(split(x, ' '))) / size(split(x, ' '))",
    "fresh_lines": "size(array_distinct(split(x, '\\n'))) / size(split(x, '\\n'))",
    "fresh_words": "size(array_distinct(split(x, ' '))) / size(split(x, ' '))",
    "line_length": "ln(1 + n / size(split(x, '\\n')))",
}
NAMES = list(STATISTICS)
#: x and n where they stand for the text and its size.
_NAMED = re.compile(r"(?<![\w\\])[xn](?!\w)")

#: statistic, is the value to be above?, threshold
Condition = tuple[int, bool, float]
Rule = tuple[Condition, ...]


def with_statistics(docs: DataFrame) -> DataFrame:
    """The rows with a column ``__s_name`` for each statistic of ``text``.

    The statistics come out of a generator of one row, which a later filter on
    the score can't pass: they are computed once for each text.
    """
    rows = docs.withColumn("__x", F.coalesce(F.col("text").cast("string"), F.lit(""))).withColumn("__n", F.greatest(F.char_length("__x"), F.lit(1)).cast("double"))
    parts = [F.coalesce(F.expr(_NAMED.sub(r"__\g<0>", sql)).cast("double"), F.lit(0.0)).alias(f"__s_{name}") for name, sql in STATISTICS.items()]
    return rows.select(*docs.columns, F.inline(F.array(F.struct(*parts))))


# ------------------------------------------------------------------ fitting


def grow(x: np.ndarray, codes: np.ndarray, edges: list[np.ndarray], grad: np.ndarray, hess: np.ndarray, least: int) -> tuple[list[Rule], np.ndarray]:
    """One tree by gain over binned statistics: its nodes' rules, and the leaf value of every row."""
    rules, values = [], np.zeros(len(x))

    def split(rows: np.ndarray, path: Rule):
        if path:
            rules.append(path)
        best, g, h = (1e-9, -1, 0), grad[rows].sum(), hess[rows].sum()
        values[rows] = g / (h + 1.0)
        if len(path) == DEPTH or len(rows) < 2 * least:
            return
        for f in range(x.shape[1]):
            if not len(edges[f]):
                continue
            own = codes[rows, f]
            size = len(edges[f]) + 1
            gl, hl, nl = (np.cumsum(np.bincount(own, weights=w, minlength=size))[:-1] for w in (grad[rows], hess[rows], None))
            gain = gl**2 / (hl + 1.0) + (g - gl) ** 2 / (h - hl + 1.0) - g**2 / (h + 1.0)
            gain[(nl < least) | (len(rows) - nl < least)] = -1
            k = int(gain.argmax())
            if gain[k] > best[0]:
                best = (gain[k], f, k)
        if best[1] >= 0:
            _, f, k = best
            above = codes[rows, f] > k
            split(rows[~above], (*path, (f, False, float(edges[f][k]))))
            split(rows[above], (*path, (f, True, float(edges[f][k]))))

    split(np.arange(len(x)), ())
    return rules, values


def holds(rule: Rule, x: np.ndarray) -> np.ndarray:
    out = np.ones(len(x), bool)
    for f, above, at in rule:
        out &= x[:, f] > at if above else x[:, f] <= at
    return out


def rules_of(x: np.ndarray, y: np.ndarray) -> list[Rule]:
    """Distinct rules of boosted trees, each grown on a random half of the rows."""
    rng = np.random.default_rng(SEED)
    edges = [np.unique(np.quantile(x[:, f], np.linspace(0, 1, BINS + 1)[1:-1])) for f in range(x.shape[1])]
    edges = [e[e < x[:, f].max()] for f, e in enumerate(edges)]
    codes = np.stack([np.searchsorted(e, x[:, f], "left") for f, e in enumerate(edges)], axis=1)
    score, found = np.full(len(x), np.log(y.mean() / (1 - y.mean()))), {}
    for _ in range(TREES):
        p = 1 / (1 + np.exp(-score))
        rows = rng.permutation(len(x))[: max(1, len(x) // 2)]
        rules, _ = grow(x[rows], codes[rows], edges, (y - p)[rows], (p * (1 - p))[rows], max(3, len(x) // 500))
        if not rules:
            break
        leaves = [r for r in rules if len(r) == DEPTH or not any(o[: len(r)] == r and len(o) > len(r) for o in rules)]
        for r in rules:
            found[r] = None
        for r in leaves:
            at = holds(r, x)
            score[at] += RATE * (y - p)[at].sum() / ((p * (1 - p))[at].sum() + 1.0)
    # of rules that hold for the same rows, the first
    kept, seen = [], set()
    for r in found:
        key = np.packbits(holds(r, x)).tobytes()
        if key not in seen:
            seen.add(key)
            kept.append(r)
    return kept


def lasso(z: np.ndarray, y: np.ndarray, penalty: float, start: tuple[np.ndarray, float], steps: int = 400) -> tuple[np.ndarray, float]:
    """Logistic regression with an L1 penalty, by accelerated proximal gradient steps."""
    w, b = start
    n = len(y)
    top = 0.25 * (np.linalg.norm(z, 2) ** 2 / n + 1.0)
    v, c, t = w.copy(), b, 1.0
    for _ in range(steps):
        p = 1 / (1 + np.exp(-(z @ v + c)))
        step = v - z.T @ (p - y) / n / top
        w1 = np.sign(step) * np.maximum(np.abs(step) - penalty / top, 0)
        b1 = c - (p - y).mean() / top
        t1 = (1 + np.sqrt(1 + 4 * t * t)) / 2
        v, c = w1 + (t - 1) / t1 * (w1 - w), b1 + (t - 1) / t1 * (b1 - b)
        if np.abs(w1 - w).max(initial=0) < 1e-5 and abs(b1 - b) < 1e-5:
            return w1, b1
        w, b, t = w1, b1, t1
    return w, b


class RuleEnsemble:
    """Rules with weights, and the constant."""

    def __init__(self, rules: list[tuple[Rule, float]], constant: float):
        self.rules, self.constant = rules, constant

    @staticmethod
    def fit(x: np.ndarray, y: np.ndarray) -> RuleEnsemble:
        share = float(y.mean()) if len(y) else 0.5
        if share in (0.0, 1.0) or len(y) < 8:
            share = min(max(share, 1e-3), 1 - 1e-3)
            return RuleEnsemble([], float(np.log(share / (1 - share))))
        rules = rules_of(x, y)
        z = np.stack([holds(r, x) for r in rules], axis=1).astype(float) if rules else np.zeros((len(x), 0))
        scale = np.maximum(z.std(axis=0), 0.05)
        z /= scale
        # the penalty is chosen on a fourth of the rows
        part = np.random.default_rng(SEED + 1).random(len(y)) < 0.25
        w, b, losses = np.zeros(z.shape[1]), float(np.log(share / (1 - share))), {}
        for penalty in (0.03, 0.015, 0.008, 0.004, 0.002, 0.001):
            w, b = lasso(z[~part], y[~part], penalty, (w, b))
            p = np.clip(1 / (1 + np.exp(-(z[part] @ w + b))), 1e-6, 1 - 1e-6)
            losses[penalty] = -(y[part] * np.log(p) + (1 - y[part]) * np.log(1 - p)).mean() if part.any() else penalty
        # the sparsest of those that are about as good as the best
        penalty = max(k for k, x in losses.items() if x <= 1.1 * min(losses.values()) + 0.003)
        w, b = lasso(z, y, penalty, (np.zeros(z.shape[1]), float(np.log(share / (1 - share)))), 800)
        return RuleEnsemble([(r, float(k)) for r, k in zip(rules, w / scale, strict=True) if abs(k) > 1e-6], float(b))

    def score(self, x: np.ndarray) -> np.ndarray:
        total = np.full(len(x), self.constant)
        for r, k in self.rules:
            total += k * holds(r, x)
        return 1 / (1 + np.exp(-total))

    def column(self):
        """The score as a column over the statistics."""
        total = F.lit(self.constant)
        for rule, weight in self.rules:
            parts = [F.col(f"__s_{NAMES[f]}") > at if above else F.col(f"__s_{NAMES[f]}") <= at for f, above, at in rule]
            total = total + F.when(reduce(lambda a, b: a & b, parts), F.lit(weight)).otherwise(F.lit(0.0))
        return F.lit(1.0) / (F.lit(1.0) + F.exp(-total))


def fit(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> RuleEnsemble:
    """Fitted on at most ``sample`` labelled rows; ``labels``: doc_id, quality."""
    good = labels.where("quality IN (0, 1) AND doc_id IS NOT NULL").select(F.col("doc_id").cast("long").alias("doc_id"), "quality")
    n = good.count()
    share = min(1.0, sample / max(1, n))
    chosen = good.where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30)) <= F.lit(int(share * (1 << 30)))).orderBy(F.xxhash64("doc_id")).limit(sample)
    # at most `sample` rows of two numbers: small whatever the input
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(F.broadcast(chosen), "doc_id")
    got = with_statistics(rows).select("doc_id", "quality", *[f"__s_{n}" for n in NAMES]).orderBy("doc_id").toLocalIterator()
    table = np.array([[r["quality"], *(r[f"__s_{n}"] for n in NAMES)] for r in got], float).reshape(-1, 1 + len(NAMES))
    tidy(docs.sparkSession)
    model = RuleEnsemble.fit(table[:, 1:], table[:, 0])
    # the fit's arrays go before the rows are scored
    give_back()
    return model


def judge(docs: DataFrame, model: RuleEnsemble) -> DataFrame:
    """The rows with ``score`` and ``predicted``."""
    scored = with_statistics(docs).withColumn("score", model.column()).drop(*[f"__s_{n}" for n in NAMES])
    return scored.withColumn("predicted", F.when(F.col("score") >= CUT, 1).otherwise(0))


def held_out():
    return F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 5 == 0, F.lit(False))


def op4_quality_classifier(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "quality")
    model = fit(docs, labels.where(~held_out()))
    return judge(docs, model).select("doc_id", held_out().alias("held_out"), "score", "predicted")
