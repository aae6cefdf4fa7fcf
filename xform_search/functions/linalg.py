"""Dense kernels over Arrow blocks."""

from __future__ import annotations

from functools import lru_cache

import numpy as np
import pyarrow as pa

#: Bytes of float64 vectors that a kernel works on at once, and that a transform keeps in cache.
BLOCK_BYTES, CACHE_BYTES = 16 << 20, 1 << 18


def block_of(array: pa.ListArray | pa.StructArray, d: int) -> np.ndarray:
    """The column of vectors, lists or sparse ones, as an N x d float64 block."""
    if pa.types.is_struct(array.type):
        owner, place, value = entries(array)
        block = np.zeros((len(array), d))
        block[owner, place] = value
        return block
    return np.asarray(array.flatten(), dtype=np.float64).reshape(len(array), d)


def entries(array: pa.StructArray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of sparse vectors (d, i, v): row, place and value of each number that isn't zero."""
    place, value = array.field("i"), array.field("v")
    owner = np.repeat(np.arange(len(array)), np.diff(np.asarray(place.offsets)))
    return owner, np.asarray(place.flatten()), np.asarray(value.flatten(), dtype=np.float64)


def blocks(batches, column: str, d: int, width: int = 0):
    """(batch slice, block) of bounded size; ``width``: numbers per row that the kernel makes besides. Rows with a null coordinate are left out."""
    rows = max(1, BLOCK_BYTES // (8 * (d + width)))
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            part = batch.slice(at, rows)
            values = part.column(column).flatten()
            # sparse vectors hold no nulls
            if not isinstance(values, list) and values.null_count:
                good = np.asarray(values.is_valid()).reshape(part.num_rows, d).all(axis=1)
                part = part.filter(pa.array(good))
            if part.num_rows:
                yield part, block_of(part.column(column), d)


@lru_cache(maxsize=32)
def _signs(n: int) -> np.ndarray:
    """The normalised Hadamard matrix of order n."""
    h = np.ones((1, 1))
    while len(h) < n:
        h = np.block([[h, h], [h, -h]])
    return h / np.sqrt(n)


def fwht(block: np.ndarray) -> np.ndarray:
    """Rows of the block times the normalised Hadamard matrix; the width is a power of two.

    The matrix of order ab is the Kronecker product of those of orders a and b:
    two small products over a chunk that stays in cache, d (a + b) in all.
    """
    n = block.shape[-1]
    b = 1 << ((n.bit_length() - 1 + 1) // 2) if n > 64 else n
    a = n // b
    x = np.ascontiguousarray(block, dtype=np.float64).reshape(-1, n)
    if a == 1:
        return (x @ _signs(n)).reshape(block.shape)
    out, step = np.empty_like(x), max(1, CACHE_BYTES // (8 * n))
    left, right = _signs(a), _signs(b)
    for at in range(0, len(x), step):
        part = x[at : at + step]
        inner = (part.reshape(-1, b) @ right).reshape(len(part), a, b)
        np.matmul(left, inner, out=out[at : at + step].reshape(len(part), a, b))
    return out.reshape(block.shape)


@lru_cache(maxsize=64)
def _factors(n: int, bits: int = 4) -> tuple[int, ...]:
    """n as a product of powers of two of nearly equal size, each at most 2^bits."""
    left = n.bit_length() - 1
    parts = max(1, -(-left // bits))
    return tuple(1 << ((left + i) // parts) for i in range(parts))


def fwht_columns(block: np.ndarray, spare: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The normalised Hadamard matrix times the block, whose columns are the points: (result, the other buffer).

    Both buffers are written. Each Kronecker factor acts along the long side of
    the block, so that all products are wide and a point costs O(d log d).
    """
    n, w = block.shape
    done = 1
    for f in _factors(n):
        rest = n // (done * f) * w
        np.matmul(_signs(f), block.reshape(done, f, rest), out=spare.reshape(done, f, rest))
        block, spare = spare, block
        done *= f
    return block, spare


def hadamard(n: int) -> np.ndarray:
    return fwht(np.eye(n))


def padded(d: int) -> int:
    return 1 << max(0, (d - 1).bit_length())


def pad(block: np.ndarray, width: int) -> np.ndarray:
    return np.pad(block, [(0, 0)] * (block.ndim - 1) + [(0, width - block.shape[-1])])


def psd_factor(sigma: np.ndarray, tolerance: float = 1e-10) -> np.ndarray:
    """U with U'U = sigma, as many rows as the rank."""
    values, vectors = np.linalg.eigh((sigma + sigma.T) / 2)
    good = values > tolerance * max(1e-300, abs(values).max())
    return (vectors[:, good] * np.sqrt(values[good])).T


def orthonormal_rows(a: np.ndarray, tolerance: float = 1e-9) -> np.ndarray:
    """An orthonormal basis of the row space; fails if the rows depend on each other."""
    _, s, vt = np.linalg.svd(a, full_matrices=False)
    if len(s) and s.min() <= tolerance * s.max():
        raise ValueError("the rows are linearly dependent")
    return vt


def complement(basis: np.ndarray) -> np.ndarray:
    """Orthonormal rows spanning what the basis's rows do not."""
    return np.linalg.svd(basis, full_matrices=True)[2][basis.shape[0] :]
