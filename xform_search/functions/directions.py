"""Main directions of the groups of a table of wide sparse vectors, without a matrix of d x d numbers.

Each pass over the table multiplies all groups' scatter matrices by a few
vectors at once: a task adds up x (x'V) over its rows, the sums are added up
in pieces, and the driver turns its bases towards the largest stretch of what
the passes have shown so far (the estimate, the last change and the residual).
Passes go on until the residuals vanish to ``TOLERANCE``; no row is left out.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from xform_search.functions.linalg import entries

#: Vectors that a basis has besides those asked for, and residuals, of the largest eigenvalue, at which it is done.
SPARE, TOLERANCE = 8, 1e-9
#: Coordinates of a piece of the tasks' sums.
PIECE = 1024
#: Passes after which the job fails; it never returns directions that are not settled.
PASSES = 500


def products(rows: DataFrame, by_group: dict[int, np.ndarray]) -> dict[int, np.ndarray]:
    """Sum of x (x'v) over the rows (g, vec) of each group, for the rows v of its array; of x itself where that is None."""
    sent = rows.sparkSession.sparkContext.broadcast(by_group)

    def run(batches):
        asked, held = sent.value, {}
        for batch in batches:
            names, (owner, place, value) = batch.column("g").to_numpy(), entries(batch.column("vec"))
            for g in np.unique(names).tolist():
                at = (names == g)[owner]
                own, i, x = owner[at], place[at], value[at]
                v, d = asked[g], batch.column("vec").field("d")[0].as_py()
                if g not in held:
                    held[g] = np.zeros((1 if v is None else len(v), d))
                for k in range(len(held[g])):
                    z = None if v is None else np.bincount(own, weights=v[k][i] * x, minlength=batch.num_rows)
                    held[g][k] += np.bincount(i, weights=x if z is None else x * z[own], minlength=d)
        for g, total in held.items():
            for at in range(0, total.shape[1], PIECE):
                yield pa.RecordBatch.from_arrays([pa.array([g]), pa.array([at]), pa.array([total[:, at : at + PIECE].tobytes()], pa.binary())], ["g", "at", "v"])

    def add(table: pa.Table) -> pa.Table:
        total = np.sum([np.frombuffer(v.as_buffer()) for v in table.column("v")], axis=0)
        return pa.table({"g": table.column("g")[:1], "at": table.column("at")[:1], "v": pa.array([total.tobytes()], pa.binary())})

    ddl, found = "g long, at long, v binary", {}
    parts = rows.where(F.col("g").isin([int(g) for g in by_group])).select(F.col("g").cast("long").alias("g"), "vec").mapInArrow(run, ddl)
    for r in parts.groupBy("g", "at").applyInArrow(add, ddl).collect():
        found.setdefault(r["g"], {})[r["at"]] = np.frombuffer(bytes(r["v"])).reshape(1 if by_group[r["g"]] is None else len(by_group[r["g"]]), -1)
    # gone at once, as every pass sends its own
    sent.destroy()
    return {g: np.hstack([own[at] for at in sorted(own)]) for g, own in found.items()}


def independent(w: np.ndarray, basis: np.ndarray) -> np.ndarray:
    """Orthonormal rows spanning what the rows of w add to those of the basis; small rests are left out."""
    length = np.linalg.norm(w, axis=1)
    w = w[length > 0] / length[length > 0, None]
    for _ in range(2):
        w = w - (w @ basis.T) @ basis
    if len(w):
        _, s, vt = np.linalg.svd(w, full_matrices=False)
        w = vt[s > 1e-8]
        w = w - (w @ basis.T) @ basis
        w /= np.linalg.norm(w, axis=1)[:, None]
    return w


@dataclass
class Basis:
    """Of one group: orthonormal rows s (the estimate, the last change) and their products c, to be joined by those asked for."""

    n: int
    mean: np.ndarray
    out: np.ndarray
    rank: int
    s: np.ndarray
    c: np.ndarray
    asked: np.ndarray
    done: bool = False
    values: np.ndarray = field(default_factory=lambda: np.zeros(0))

    def add(self, product: np.ndarray) -> None:
        # the scatter about the mean, without the rows left out
        scatter = product - (self.asked @ self.out.T) @ self.out - self.n * np.outer(self.asked @ self.mean, self.mean)
        self.s, self.c = np.vstack((self.s, self.asked)), np.vstack((self.c, scatter))
        h = self.s @ self.c.T
        values, turn = np.linalg.eigh((h + h.T) / 2)
        values, turn = values[::-1], turn[:, ::-1].T
        b = min(self.rank + SPARE, len(self.s))
        x, cx = turn[:b] @ self.s, turn[:b] @ self.c
        # what rounding leaves of vectors that are all equal is no direction
        noise = 1e-13 * max(values[0], self.n * (self.mean @ self.mean))
        self.values = np.where(values > noise, values, 0.0)[: self.rank]
        rest = cx - values[:b, None] * x
        change = turn[:b].copy()
        change[:, : min(b, len(self.s) - len(self.asked))] = 0
        change = independent(change, turn[:b]) if len(self.s) > b else np.zeros((0, len(self.s)))
        self.s, self.c = np.vstack((x, change @ self.s)), np.vstack((cx, change @ self.c))
        self.asked = independent(rest, self.s)
        self.done = not len(self.asked) or np.linalg.norm(rest[: self.rank], axis=1).max() <= max(TOLERANCE * values[0], noise)


def basis_bytes(d: int, rank: int) -> int:
    """Of one group on the driver: three blocks of vectors and their products."""
    return 6 * 8 * d * (rank + SPARE)


def main_directions(rows: DataFrame, counts: dict[int, int], d: int, rank: int, out: dict[int, np.ndarray] | None = None) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """(singular values, directions as rows) of each group's vectors about their mean, ``rank`` at most.

    ``rows``: (g, vec), sparse; ``counts``: rows of each group; ``out``: vectors among them that take no part.
    """
    sums, rng, bases = products(rows, dict.fromkeys(counts)), np.random.default_rng(7), {}
    for g, n in counts.items():
        without = np.zeros((0, d)) if out is None else out[g]
        first = np.linalg.qr(rng.standard_normal((d, min(d, rank + SPARE))))[0].T
        bases[g] = Basis(n - len(without), (sums[g][0] - without.sum(axis=0)) / (n - len(without)), without, rank, np.zeros((0, d)), np.zeros((0, d)), first)
    for _ in range(PASSES):
        open_ = {g: b.asked for g, b in bases.items() if not b.done}
        if not open_:
            # n rows about their mean have n - 1 directions at most
            return {g: (np.sqrt(b.values[: b.n - 1]), b.s[: min(rank, b.n - 1)]) for g, b in bases.items()}
        found = products(rows, open_)
        for g in open_:
            bases[g].add(found[g])
    raise RuntimeError(f"main directions didn't settle in {PASSES} passes")
