"""Transform matrices, selectors and coefficient orders: small constants that are built on the driver."""

from __future__ import annotations

from functools import lru_cache

import numpy as np

from .spec import CodecSpec


@lru_cache
def basis(n: int = 8, kind: str = "dct2") -> np.ndarray:
    """Orthonormal transform, one frequency a row."""
    if kind == "identity":
        return np.eye(n)
    if kind == "lift4":  # the orthonormal form of the 4-point lifted transform of fixed-rate floating-point coders
        m = np.array([[4, 4, 4, 4], [5, 1, -1, -5], [-4, 4, 4, -4], [-2, 6, -6, 2]]) / 16
        q, r = np.linalg.qr(m.T)
        return (q * np.sign(np.diag(r))).T
    t = np.cos(np.pi * np.outer(np.arange(n), 2 * np.arange(n) + 1) / (2 * n)) * np.sqrt(2 / n)
    t[0] /= np.sqrt(2)
    return t


def transform_pointwise(cells: np.ndarray) -> np.ndarray:
    """The transform by its double sum, with the prefactor 2 / n that makes it equal the matrix form for every n."""
    n = len(cells)
    s = np.cos(np.outer(2 * np.arange(n) + 1, np.arange(n)) * np.pi / (2 * n))
    c = np.where(np.arange(n) == 0, np.sqrt(0.5), 1.0)
    return 2 / n * np.outer(c, c) * np.einsum("xy,xi,yj->ij", cells, s, s)


def selector(n: int, keep: int, block: int = 8) -> np.ndarray:
    """0/1 matrix that picks the first `keep` of every `block` rows."""
    at = np.flatnonzero(np.arange(n) % block < keep)
    m = np.zeros((len(at), n))
    m[np.arange(len(at)), at] = 1
    return m


def big_basis(n: int, block: int = 8, kind: str = "dct2") -> np.ndarray:
    return np.kron(np.eye(n // block), basis(block, kind))


@lru_cache
def operators(n: int, spec: CodecSpec) -> np.ndarray:
    """Selector and transform folded into one matrix: it compresses from the left, its transpose from the right."""
    return selector(n, spec.keep, spec.block) @ big_basis(n, spec.block, spec.basis)


@lru_cache
def triangle_index(keep: int) -> tuple[int, ...]:
    """Places, in a row-major corner, of the coefficients above its antidiagonal, that one included."""
    return tuple(i * keep + j for i in range(keep) for j in range(keep - i))


@lru_cache
def zigzag_index(n: int = 8) -> tuple[int, ...]:
    """Row-major places along antidiagonals whose direction alternates."""
    order = sorted(((i + j, i if (i + j) % 2 else j, i * n + j) for i in range(n) for j in range(n)))
    return tuple(k for *_, k in order)


@lru_cache
def shell_index(keep: int, block: int = 8) -> tuple[int, ...]:
    """Row-major places of the coefficients whose larger index is keep - 1: what a codec adds to the one before."""
    k = keep - 1
    return tuple(i * block + j for i in range(block) for j in range(block) if max(i, j) == k)
