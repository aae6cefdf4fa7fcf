"""Hash functions of points and of query matrices.

A quadratic hash is the plain Gaussian-projection hash of the lifted point
vec(xx'), which is x'Zx for a random symmetric Z; a query matrix hashes to
-tr(Z M'M) with the same Z. Kinds differ in how Z is drawn and applied:

* ``dense``: Z as drawn, O(d^2); ``symmetric``: its symmetric part, the same value;
* ``spectral``: Z = R'LR with R three rounds of signs and Hadamard passes and L
  the spectrum of a symmetric Gaussian matrix, O(d log d);
* ``haar``: the spectral form with a true random rotation, for comparison;
* ``sampled``: a share of the d^2 products, rescaled;
* ``fastproj``: x'Tx with T a sparse Gaussian matrix times a Hadamard and sign pass.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from xform_search.functions.linalg import CACHE_BYTES, blocks, fwht, fwht_columns, hadamard, pad, padded


#: Dimensions and bytes of coefficients up to which spectral forms are applied to lifted points, and bytes of these made at once.
LIFT_BELOW, LIFT_BYTES, LIFT_CHUNK = 130, 64 << 20, 2 << 20


def symmetric_gaussian(d: int, rng: np.random.Generator) -> np.ndarray:
    """Independent upper triangle, diagonal N(0, 1), the rest N(0, 1/2)."""
    a = rng.standard_normal((d, d))
    return (a + a.T) / 2


def draw_spectrum(d: int, rng: np.random.Generator, tridiagonal: bool = False) -> np.ndarray:
    """Eigenvalues of a symmetric Gaussian matrix; in the tridiagonal model of that law the draw itself is O(d)."""
    if tridiagonal:
        side = np.sqrt(rng.chisquare(np.arange(d - 1, 0, -1)) / 2) if d > 1 else np.zeros(0)
        m = np.diag(rng.standard_normal(d)) + np.diag(side, 1) + np.diag(side, -1)
        return np.linalg.eigvalsh(m)
    return np.linalg.eigvalsh(symmetric_gaussian(d, rng))


@dataclass(frozen=True)
class GaussianHash:
    """floor((t'y + b) / W) of a plain vector."""

    d: int
    count: int
    width: float
    seed: int = 42

    @cached_property
    def drawn(self) -> tuple[np.ndarray, np.ndarray]:
        rng = np.random.default_rng(self.seed)
        return rng.standard_normal((self.count, self.d)), rng.uniform(0, self.width, self.count)

    def raw(self, y: np.ndarray) -> np.ndarray:
        return y @ self.drawn[0].T

    def codes(self, y: np.ndarray) -> np.ndarray:
        return np.floor((self.raw(y) + self.drawn[1]) / self.width).astype(np.int32)


@dataclass(frozen=True)
class QuadHash:
    """``count`` quadratic hashes of d-dimensional points, regenerated from the seed wherever they are needed."""

    d: int
    count: int
    width: float = 1.0
    kind: str = "spectral"
    seed: int = 42
    alpha: float = 0.1

    @property
    def wide(self) -> int:
        return padded(self.d) if self.kind in ("spectral", "fastproj", "haar") else self.d

    def _rng(self, t: int) -> np.random.Generator:
        return np.random.default_rng([self.seed, t])

    @cached_property
    def offsets(self) -> np.ndarray:
        return np.random.default_rng([self.seed, 1 << 30]).uniform(0, self.width, self.count)

    @cached_property
    def parts(self) -> list[tuple]:
        out = []
        for t in range(self.count):
            rng, n = self._rng(t), self.wide
            if self.kind in ("dense", "symmetric"):
                z = rng.standard_normal((n, n))
                out.append((z if self.kind == "dense" else (z + z.T) / 2,))
            elif self.kind == "spectral":
                out.append((rng.permutation(draw_spectrum(n, rng, n > 64)), rng.choice((-1.0, 1.0), (3, n))))
            elif self.kind == "haar":
                q, r = np.linalg.qr(rng.standard_normal((n, n)))
                out.append((draw_spectrum(n, rng), q * np.sign(np.diag(r))))
            elif self.kind == "sampled":
                m = max(1, round(self.alpha * n * n))
                out.append((rng.integers(0, n, m), rng.integers(0, n, m), rng.standard_normal(m) * np.sqrt(n * n / m)))
            elif self.kind == "fastproj":
                m = max(4, n // 4)
                rows = np.stack([rng.choice(n, m, replace=False) for _ in range(n)])
                out.append((rows, rng.standard_normal((n, m)) * np.sqrt(n / m), rng.choice((-1.0, 1.0), n)))
            else:
                raise ValueError(f"kind {self.kind!r} isn't known")
        return out

    def rotate(self, x: np.ndarray, signs: np.ndarray) -> np.ndarray:
        """Three rounds of signs and transform, over chunks that stay in cache."""
        step = max(1, CACHE_BYTES // (8 * x.shape[1]))
        out = np.empty(x.shape)
        for at in range(0, len(x), step):
            part = x[at : at + step]
            for s in signs:
                part = fwht(part * s)
            out[at : at + step] = part
        return out

    def raw(self, x: np.ndarray) -> np.ndarray:
        """N x count of x'Zx."""
        if self.kind == "spectral" and self.lifts:
            return self._lifted(x)
        x = pad(x, self.wide)
        out = np.empty((len(x), self.count))
        if self.kind == "spectral":
            self._spectral_into(x, out)
            return out
        for t, p in enumerate(self.parts):
            out[:, t] = self._form(x, x, p)
        return out

    @property
    def lifts(self) -> bool:
        """Is one product of the points' squares and products with all Z at once the cheaper way? For many functions of few dimensions it is."""
        return self.d <= LIFT_BELOW and self.count >= self.d and self.d * (self.d + 1) // 2 * self.count * 8 <= LIFT_BYTES

    @cached_property
    def _flat(self) -> np.ndarray:
        """d(d + 1)/2 x count: each spectral Z over the first d coordinates, its upper triangle."""
        at = np.triu_indices(self.d)
        twice = np.where(at[0] == at[1], 1.0, 2.0)
        eye, out = pad(np.eye(self.d), self.wide), np.empty((len(twice), self.count))
        for t, (spectrum, signs) in enumerate(self.parts):
            turned = self.rotate(eye, signs)
            out[:, t] = ((turned * spectrum) @ turned.T)[at] * twice
        return out

    def _lifted(self, x: np.ndarray) -> np.ndarray:
        """The same values as products of the lifted points, chunk by chunk."""
        d, flat, out = self.d, self._flat, np.empty((len(x), self.count))
        step = max(16, LIFT_CHUNK // (8 * len(flat)))
        lifted = np.empty((min(step, len(x)), len(flat)))
        for k in range(0, len(x), step):
            part = x[k : k + step]
            own, at = lifted[: len(part)], 0
            for i in range(d):
                np.multiply(part[:, i:], part[:, i : i + 1], out=own[:, at : at + d - i])
                at += d - i
            np.matmul(own, flat, out=out[k : k + step])
        return out

    def _spectral_into(self, x: np.ndarray, out: np.ndarray) -> None:
        """All spectral hashes, chunk by chunk: a chunk, turned so that points are columns, stays in cache for every function."""
        step = max(8, CACHE_BYTES // (8 * self.wide))
        for at in range(0, len(x), step):
            points = np.ascontiguousarray(x[at : at + step].T)
            a, b = np.empty_like(points), np.empty_like(points)
            for t, (spectrum, signs) in enumerate(self.parts):
                np.multiply(points, signs[0][:, None], out=a)
                a, b = fwht_columns(a, b)
                for s in signs[1:]:
                    a *= s[:, None]
                    a, b = fwht_columns(a, b)
                np.square(a, out=a)
                out[at : at + step, t] = spectrum @ a

    def _form(self, x: np.ndarray, y: np.ndarray, p: tuple) -> np.ndarray:
        if self.kind in ("dense", "symmetric"):
            return np.einsum("ij,ij->i", x @ p[0], y)
        if self.kind == "spectral":
            u = self.rotate(x, p[1])
            return np.square(u) @ p[0] if x is y else (u * self.rotate(y, p[1])) @ p[0]
        if self.kind == "haar":
            return ((x @ p[1].T) * (y @ p[1].T)) @ p[0]
        if self.kind == "sampled":
            return (x[:, p[0]] * y[:, p[1]]) @ p[2]
        mixed = fwht(y * p[2])
        return np.einsum("ij,ij->i", x, np.einsum("nim,im->ni", mixed[:, p[0]], p[1]))

    def bilinear(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """count values of a'Zb."""
        a, b = pad(a[None, :], self.wide), pad(b[None, :], self.wide)
        return np.array([self._form(a, b, p)[0] for p in self.parts])

    @cached_property
    def traces(self) -> np.ndarray:
        """Trace of each Z over the first d coordinates."""
        eye = np.eye(self.d)
        return self.raw(eye).sum(axis=0)

    def dense_forms(self) -> list[np.ndarray]:
        """Each Z as a matrix over the first d coordinates, for small d."""
        eye = pad(np.eye(self.d), self.wide)
        out = []
        for p in self.parts:
            z = np.stack([self._form(np.repeat(eye[i][None, :], self.d, 0), eye, p) for i in range(self.d)])
            out.append(z)
        return out

    def raw_query(self, m: np.ndarray, scale: float = 1.0, shift: float = 0.0) -> np.ndarray:
        """-c^2 tr(Z M'M) + s tr(Z): the rows of M hashed like points, O(r d log d) for the spectral kind."""
        return -scale**2 * self.raw(m).sum(axis=0) + shift * self.traces

    def raw_queries(self, ms: list[np.ndarray], scales: list[float], shifts: list[float]) -> np.ndarray:
        """``raw_query`` of many matrices. Where these have more rows than a few Z have, each Z is written out
        once and meets the Gram matrices M'M of all queries in one product: O(d^2) a query, whatever its rows."""
        d, size = self.d, self.d * (self.d + 1) // 2
        if self.kind != "spectral" or sum(map(len, ms)) <= 4 * d or 8 * size > LIFT_BYTES:
            return np.array([self.raw_query(*of) for of in zip(ms, scales, shifts, strict=True)]).reshape(len(ms), self.count)
        at, out, traces = np.triu_indices(d), np.empty((len(ms), self.count)), np.empty(self.count)
        twice, eye, diagonal = np.where(at[0] == at[1], 1.0, 2.0), pad(np.eye(d), self.wide), np.flatnonzero(at[0] == at[1])
        step, some = max(1, LIFT_BYTES // (8 * size)), max(1, LIFT_BYTES // (64 * size))
        for k in range(0, len(ms), step):
            grams = np.array([(m.T @ m)[at] * twice for m in ms[k : k + step]])
            for t in range(0, self.count, some):
                flat = np.empty((len(self.parts[t : t + some]), size))
                for row, (spectrum, signs) in zip(flat, self.parts[t : t + some], strict=True):
                    turned = self.rotate(eye, signs)
                    row[:] = ((turned * spectrum) @ turned.T)[at]
                out[k : k + step, t : t + some] = grams @ flat.T
                traces[t : t + some] = flat[:, diagonal].sum(axis=1)
        return -np.square(scales)[:, None] * out + np.asarray(shifts)[:, None] * traces

    def codes(self, raw: np.ndarray) -> np.ndarray:
        return np.floor((raw + self.offsets) / self.width).astype(np.int64)


def best_shift(m: np.ndarray, v: float, scale: float = 1.0) -> float:
    """The multiple of the identity that brings the lifted query nearest to the lifted points of length v; order is kept."""
    return (v * v + scale**2 * float(np.sum(m * m))) / m.shape[1]


def balanced_scale(m: np.ndarray, v: float) -> float:
    """Scale of M at which the shifted lift is about as long as the lifted points."""
    g = m.T @ m
    rest = np.linalg.norm(g - np.trace(g) / len(g) * np.eye(len(g)))
    return float(np.sqrt(v * v / rest)) if rest > 1e-12 else 1.0


def hashed(data: DataFrame, family, kind: str = "codes") -> DataFrame:
    """id and the codes (``codes``) or raw values (``raw``) of each row."""
    d = family.d
    ddl = "id long, codes array<long>" if kind == "codes" else "id long, raw array<double>"

    def run(batches):
        for part, x in blocks(batches, "vec", d, 4 * padded(d)):
            raw = family.raw(x)
            value = raw if kind == "raw" else (family.codes(x).astype(np.int64) if isinstance(family, GaussianHash) else family.codes(raw))
            flat = pa.ListArray.from_arrays(pa.array(np.arange(0, value.size + 1, value.shape[1], dtype=np.int32)), pa.array(value.ravel()))
            yield pa.RecordBatch.from_arrays([part.column("id"), flat], ["id", kind])

    return data.select("id", F.col("vec").cast("array<double>").alias("vec")).mapInArrow(run, ddl)


def norm_parts(data: DataFrame, parts: int) -> DataFrame:
    """Rows with ``part``, ranges of equal count of the vector's length: each part can have its own longest row."""
    from xform_search.functions.vectors import norm

    measured = data.withColumn("length", norm(F.col("vec").cast("array<double>")))
    edges = measured.select(F.percentile("length", F.array(*[F.lit(k / parts) for k in range(1, parts)])).alias("e")).first()["e"] or []
    return measured.withColumn("part", sum((F.when(F.col("length") > e, 1).otherwise(0) for e in edges), F.lit(0)))


def law_statistics(x: np.ndarray, kind: str, draws: int, seed: int = 0) -> dict[str, float]:
    """Moments and Kolmogorov distance of x'Zx / |x|^2 over draws of Z, against the standard normal law."""
    from statistics import NormalDist

    values = np.sort(QuadHash(len(x), draws, 1.0, kind, seed).raw(x[None, :])[0] / float(x @ x))
    z = (values - values.mean()) / values.std()
    normal = np.array([NormalDist().cdf(v) for v in values])
    steps = np.arange(1, draws + 1) / draws
    return {"mean": float(values.mean()), "variance": float(values.var()), "kurtosis": float((z**4).mean()), "distance": float(max(np.abs(steps - normal).max(), np.abs(steps - 1 / draws - normal).max()))}


__all__ = ["GaussianHash", "QuadHash", "balanced_scale", "best_shift", "draw_spectrum", "hadamard", "hashed", "law_statistics", "norm_parts", "symmetric_gaussian"]
