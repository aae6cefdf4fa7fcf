"""Query forms, and the reductions of special problems to them.

The general query is (M, q): find the rows x for which Mx is closest to q. M
may have any number of rows; a diagonal M stays a vector.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from xform_search.functions.linalg import complement, orthonormal_rows, psd_factor
from xform_search.functions.vectors import squared_norm


@dataclass(frozen=True)
class TransformQuery:
    """One query. ``m`` is r x d, or None with ``diag`` for a diagonal matrix; ``sign`` -1 with ``lift`` turns
    the squared length into ``lift - length`` (see ``subspace_max_proj``)."""

    qid: int
    m: np.ndarray | None
    q: np.ndarray
    k: int = 10
    kind: str = "general"
    diag: np.ndarray | None = None

    @property
    def matrix(self) -> np.ndarray:
        return np.diag(self.diag) if self.m is None else self.m

    @property
    def d(self) -> int:
        return len(self.diag) if self.m is None else self.m.shape[1]


@dataclass(frozen=True)
class Subspace:
    """The points z with Az = b, A with orthonormal rows; p is the point nearest to the origin, basis its directions."""

    a: np.ndarray
    b: np.ndarray

    @staticmethod
    def through(points: np.ndarray) -> Subspace:
        """The affine span of points; fails if they span less than their number allows."""
        a = complement(orthonormal_rows(points[1:] - points[0]))
        return Subspace(a, a @ points[0])

    @staticmethod
    def solving(a0: np.ndarray, b0: np.ndarray) -> Subspace:
        a = orthonormal_rows(a0)
        return Subspace(a, a @ np.linalg.lstsq(a0, b0, rcond=None)[0])

    @property
    def basis(self) -> np.ndarray:
        return complement(self.a)

    @property
    def p(self) -> np.ndarray:
        return self.a.T @ self.b

    def linear_part(self) -> Subspace:
        return Subspace(self.a, np.zeros(len(self.b)))


def kernel_factor(sigma: np.ndarray) -> np.ndarray:
    """U with U'U = sigma: by Cholesky where the kernel is large and positive definite, else from its spectrum, with as many rows as the rank."""
    if len(sigma) > 128:
        try:
            return np.linalg.cholesky((sigma + sigma.T) / 2).T
        except np.linalg.LinAlgError:
            pass
    return psd_factor(sigma)


def l2_query(qid: int, q: np.ndarray, k: int = 10) -> TransformQuery:
    return TransformQuery(qid, None, q, k, "l2", np.ones(len(q)))


def mahalanobis_query(qid: int, sigma: np.ndarray, q: np.ndarray, k: int = 10) -> TransformQuery:
    u = kernel_factor(sigma)
    return TransformQuery(qid, u, u @ q, k, "mahalanobis")


def weighted_query(qid: int, weights: np.ndarray, q: np.ndarray, k: int = 10) -> TransformQuery:
    return TransformQuery(qid, None, weights * q, k, "weighted", weights)


def hyperplane_query(qid: int, a: np.ndarray, k: int = 10) -> TransformQuery:
    return TransformQuery(qid, a[None, :], np.zeros(1), k, "hyperplane")


def subspace_min_dist(qid: int, s: Subspace, k: int = 10, form: str = "rows") -> TransformQuery:
    """Nearest to the subspace. ``square``: A'A and A'b; ``rows``: A and b, the same lengths with fewer rows."""
    if form == "square":
        return TransformQuery(qid, s.a.T @ s.a, s.a.T @ s.b, k, "subspace_min_dist")
    return TransformQuery(qid, s.a, s.b, k, "subspace_min_dist")


def subspace_min_proj(qid: int, s: Subspace, k: int = 10, form: str = "rows") -> TransformQuery:
    """Smallest projection onto the directions of the subspace; a true affine projection has the same order."""
    if form == "square":
        return TransformQuery(qid, np.eye(s.a.shape[1]) - s.a.T @ s.a, np.zeros(s.a.shape[1]), k, "subspace_min_proj")
    basis = s.basis
    return TransformQuery(qid, basis, np.zeros(len(basis)), k, "subspace_min_proj")


def subspace_max_proj(qid: int, s: Subspace, k: int = 10, normalised: bool = True) -> TransformQuery:
    """Largest projection: for rows of one length, the nearest to the parallel linear subspace. For others, over
    rows with the coordinate that ``normalize`` appends, which M then keeps."""
    a = s.a
    if not normalised:
        a = np.block([[a, np.zeros((len(a), 1))], [np.zeros((1, a.shape[1])), np.ones((1, 1))]])
    return TransformQuery(qid, a, np.zeros(len(a)), k, "subspace_max_proj")


def homogenize(data: DataFrame) -> DataFrame:
    return data.withColumn("vec", F.concat(F.col("vec").cast("array<double>"), F.array(F.lit(1.0))))


def homogenize_query(t: TransformQuery) -> TransformQuery:
    m = t.matrix
    return replace(t, m=np.hstack([m, -t.q[:, None]]), q=np.zeros(len(m)), diag=None)


def largest_norm(data: DataFrame) -> float:
    return float(np.sqrt(data.agg(F.max(squared_norm(F.col("vec").cast("array<double>"))).alias("v")).first()["v"] or 0.0))


def normalize(data: DataFrame, v: float | None = None) -> DataFrame:
    """Appends what lifts every row to the length v (the largest, if not given)."""
    v = largest_norm(data) if v is None else v
    x = F.col("vec").cast("array<double>")
    return data.withColumn("vec", F.concat(x, F.array(F.sqrt(F.greatest(F.lit(v * v) - squared_norm(x), F.lit(0.0))))))


def widen_query(t: TransformQuery) -> TransformQuery:
    """A zero column for the coordinate that ``normalize`` appends."""
    m = t.matrix
    return replace(t, m=np.hstack([m, np.zeros((len(m), 1))]), diag=None)


def to_matrix_only(data: DataFrame, queries: list[TransformQuery], v: float | None = None, elide: bool = False) -> tuple[DataFrame, list[TransformQuery]]:
    """Both sides with q = 0 and rows of one length. ``elide`` leaves out a step that the input makes void."""
    if not elide or any(np.any(t.q) for t in queries):
        data, queries = homogenize(data), [homogenize_query(t) for t in queries]
        v = None if v is None else float(np.sqrt(v * v + 1.0))
    if elide:
        low = data.agg(F.min(squared_norm(F.col("vec").cast("array<double>"))).alias("v")).first()["v"]
        if low is not None and abs(np.sqrt(low) - largest_norm(data)) < 1e-6:
            return data, queries
    return normalize(data, v), [widen_query(t) for t in queries]


def lift_data(vec):
    """vec(x x') as a column, for tests of small d."""
    return F.flatten(F.transform(vec, lambda x: F.transform(vec, lambda y: x * y)))


def lift_query(m: np.ndarray) -> np.ndarray:
    return -(m.T @ m).ravel()
