"""Pieces of DuckDB SQL for the twins."""

from __future__ import annotations

import numpy as np


def num(x: float) -> str:
    text = repr(float(x))
    return text if "e" in text or "inf" in text else text + "e0"


def arr(v) -> str:
    return "[" + ",".join(map(num, v)) + "]"


def mat(m) -> str:
    return "[" + ",".join(map(arr, m)) + "]"


def emb(d: int) -> str:
    return f"SELECT vec_id AS id, list_transform(embedding[1:{d}], lambda v: v::DOUBLE) AS x, label FROM embeddings"


def squared(m: str, x: str, q: str) -> str:
    return f"list_sum(list_transform(range(1, len({m}) + 1), lambda i: power(list_dot_product({m}[i], {x}) - {q}[i], 2)))"


def asked(queries) -> str:
    """A table of the queries: qid, m, q, k."""
    rows = ",".join(f"({t.qid}, {mat(t.matrix)}, {arr(t.q)}, {t.k})" for t in queries)
    return f"(SELECT * FROM (VALUES {rows}) v(qid, m, q, k))"


def best(scored: str, k: int | str) -> str:
    """The best k of (qid, id, d)."""
    return f"""SELECT qid::BIGINT AS qid, id::BIGINT AS id, round(d, 6) AS dist, rank::BIGINT AS rank
FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY d, id) AS rank FROM ({scored})) WHERE rank <= {k}"""


def exact(source: str, queries, k: int | str = "k") -> str:
    """The exact search of the queries in (id, x) rows."""
    return best(f"SELECT qid, id, k, sqrt({squared('m', 'x', 'q')}) AS d FROM ({source}), {asked(queries)}", k)


def within(pairs: str, source: str, queries, k: int) -> str:
    """The best k of (qid, id) pairs."""
    return best(f"SELECT p.qid, p.id, sqrt({squared('m', 'x', 'q')}) AS d FROM ({pairs}) p JOIN ({source}) s USING (id) JOIN {asked(queries)} a USING (qid)", k)


def reduced(source: str, length: float, homogenized: bool = True) -> str:
    """(id, y): rows brought to one length."""
    extra, more = ("[1e0], ", " + 1e0") if homogenized else ("", "")
    return f"SELECT id, list_concat(x, {extra}[sqrt(greatest({num(length * length)} - (list_dot_product(x, x){more}), 0))]) AS y FROM ({source})".replace("list_concat(x, [1e0], [", "list_concat(list_concat(x, [1e0]), [")


def functions(family) -> str:
    """(t, z, b): the quadratic forms and offsets of a family."""
    rows = ",".join(f"({t}, {mat(z)}, {num(b)})" for t, (z, b) in enumerate(zip(family.dense_forms(), family.offsets, strict=True)))
    return f"(SELECT * FROM (VALUES {rows}) v(t, z, b))"


def raw(source: str, family) -> str:
    """(id, t, v, b): raw values of (id, y) rows."""
    return f"SELECT id, t, b, list_dot_product(list_transform(z, lambda r: list_dot_product(r, y)), y) AS v FROM ({source}), {functions(family)}"


def codes(source: str, family) -> str:
    return f"SELECT id, t, floor((v + b) / {num(family.width)})::BIGINT AS code FROM ({raw(source, family)})"


def buckets(source: str, family, per_table: int) -> str:
    """(tbl, bucket, id)."""
    from xform_search.operators.index import MIX

    return f"SELECT (t // {per_table})::BIGINT AS tbl, sum(code * power({MIX}, {per_table - 1} - t % {per_table}))::BIGINT AS bucket, id FROM ({codes(source, family)}) GROUP BY id, t // {per_table}"


def probes(found: dict[int, list[tuple[int, int]]]) -> str:
    rows = ",".join(f"({q},{t},{b})" for q, own in found.items() for t, b in own)
    return f"(SELECT * FROM (VALUES {rows}) v(qid, tbl, bucket))"


def listed(name: str, values, columns: str) -> str:
    rows = ",".join("(" + ",".join(str(x) for x in v) + ")" for v in values)
    return f"(SELECT * FROM (VALUES {rows}) {name}({columns}))"


def rng(seed: int) -> np.random.Generator:
    return np.random.default_rng(seed)
