"""Batched codecs over arrays of blocks, and the map functions that Spark runs on Arrow batches.

Blocks are rows of an (n, block * block) array. One matrix product per axis codes a whole batch; coefficients that are
not kept are never computed, and the triangle is picked in the same pass.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa

from .basis import basis, operators, triangle_index
from .spec import CodecSpec

_STORE = {"double": pa.float64(), "float": pa.float32(), "half": pa.float32()}


def encode(cells: np.ndarray, spec: CodecSpec) -> np.ndarray:
    b, k = spec.block, spec.keep
    t = basis(b, spec.basis)[:k]
    kept = np.einsum("nxj,ix->nij", (cells.reshape(-1, b) @ t.T).reshape(-1, b, k), t, optimize=True).reshape(-1, k * k)
    return kept[:, list(triangle_index(k))] if spec.shape == "triangle" else kept


def decode(kept: np.ndarray, spec: CodecSpec) -> np.ndarray:
    b, k = spec.block, spec.keep
    if spec.shape == "triangle":
        full = np.zeros((len(kept), k * k))
        full[:, list(triangle_index(k))] = kept
        kept = full
    t = basis(b, spec.basis)[:k]
    return np.matmul(t.T, (kept.reshape(-1, k) @ t).reshape(-1, k, b)).reshape(-1, b * b)


def project(cells: np.ndarray, spec: CodecSpec) -> np.ndarray:
    """Encoding and decoding in one step: for the corner a projector on each side."""
    if spec.shape == "triangle":
        return decode(encode(cells, spec), spec)
    b = spec.block
    t = basis(b, spec.basis)[: spec.keep]
    p = t.T @ t
    return np.matmul(p.T, (cells.reshape(-1, b) @ p).reshape(-1, b, b)).reshape(-1, b * b)


def blocks_of(planes: np.ndarray, block: int) -> np.ndarray:
    """(n, h, w) to (n * h/block * w/block, block * block), blocks in row order."""
    n, h, w = planes.shape
    return planes.reshape(n, h // block, block, w // block, block).swapaxes(2, 3).reshape(-1, block * block)


def planes_of(blocks: np.ndarray, h: int, w: int, block: int) -> np.ndarray:
    return blocks.reshape(-1, h // block, w // block, block, block).swapaxes(2, 3).reshape(-1, h, w)


def dense_encode(planes: np.ndarray, spec: CodecSpec) -> np.ndarray:
    """Whole planes by two dense products with the folded operators; with splits, sub-tile after sub-tile, so that the operators shrink."""
    n, h, w = planes.shape
    s = spec.splits
    left, right = operators(h // s, spec), operators(w // s, spec)
    kh, kw = len(left), len(right)
    out = np.empty((n, kh * s, kw * s))
    for ty in range(s):
        for tx in range(s):
            tile = planes[:, ty * h // s : (ty + 1) * h // s, tx * w // s : (tx + 1) * w // s]
            out[:, ty * kh : (ty + 1) * kh, tx * kw : (tx + 1) * kw] = left @ (tile @ right.T)
    if spec.shape == "triangle":  # the gather: each block's corner without its lower right
        return blocks_of(out, spec.keep)[:, list(triangle_index(spec.keep))].reshape(n, -1)
    return out


def dense_decode(packed: np.ndarray, h: int, w: int, spec: CodecSpec) -> np.ndarray:
    s = spec.splits
    left, right = operators(h // s, spec), operators(w // s, spec)
    kh, kw = len(left), len(right)
    back = np.ascontiguousarray(left.T)
    out = np.empty((len(packed), h, w))
    if spec.shape == "triangle":  # the scatter
        full = np.zeros((packed.size // spec.arity, spec.keep**2))
        full[:, list(triangle_index(spec.keep))] = packed.reshape(-1, spec.arity)
        packed = planes_of(full, kh * s, kw * s, spec.keep)
    packed = packed.reshape(-1, kh * s, kw * s)
    for ty in range(s):
        for tx in range(s):
            tile = packed[:, ty * kh : (ty + 1) * kh, tx * kw : (tx + 1) * kw]
            out[:, ty * h // s : (ty + 1) * h // s, tx * w // s : (tx + 1) * w // s] = back @ (tile @ right)
    return out


def fit_edges(planes: np.ndarray, h: int, w: int, edge: str) -> np.ndarray:
    """Planes with sides h x w, cropped or padded."""
    planes = planes[:, :h, :w]
    pad = ((0, 0), (0, h - planes.shape[1]), (0, w - planes.shape[2]))
    return np.pad(planes, pad, mode="edge" if edge == "pad_edge" else "constant")


def matrix_of(column: pa.Array) -> np.ndarray:
    """A list column with equal lengths as a float64 matrix; nulls become NaN. Packed doubles and code points kept as text too."""
    if not pa.types.is_list(column.type):
        return unpacked(column, np.float64).astype(np.float64, copy=False)
    flat = column.flatten()
    return flat.to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(column), -1)


def lists_of(m: np.ndarray, kind: pa.DataType = pa.float64()) -> pa.Array:  # noqa: B008
    n, k = m.shape
    flat = pa.array(np.ascontiguousarray(m).ravel().astype(kind.to_pandas_dtype(), copy=False))
    return pa.ListArray.from_arrays(pa.array(np.arange(n + 1, dtype=np.int32) * k), flat)


def packed_of(m: np.ndarray, kind: type = np.float32) -> pa.Array:
    """Rows of values, by default in single precision, as binaries, which pass between Spark and Python as they are."""
    m = np.ascontiguousarray(m, kind)
    at = np.arange(len(m) + 1, dtype=np.int32) * (m.shape[1] * m.itemsize)
    return pa.Array.from_buffers(pa.binary(), len(m), [None, pa.py_buffer(at), pa.py_buffer(m)])


def texts_of(m: np.ndarray) -> pa.Array:
    """Rows of code points as strings: what they take is what text takes."""
    points = m.astype("<u4")
    text = points.tobytes().decode("utf-32-le").encode()
    at = np.arange(len(m) + 1, dtype=np.int64) * m.shape[1]
    if len(text) > points.size:  # some take more than a byte
        at[1:] += np.cumsum(sum((points >= more).sum(axis=1) for more in (0x80, 0x800, 0x10000)))
    return pa.Array.from_buffers(pa.string(), len(m), [None, pa.py_buffer(at.astype(np.int32)), pa.py_buffer(text)])


def unpacked(column: pa.Array, kind: type = np.float32) -> np.ndarray:
    """The matrix of packed rows, not copied; of lists of equal lengths too, in their own precision, and of strings of equal lengths their code points."""
    if pa.types.is_list(column.type):
        return column.flatten().to_numpy(zero_copy_only=False).reshape(len(column), -1)
    at = np.frombuffer(column.buffers()[1], np.int32)[column.offset : column.offset + len(column) + 1]
    if pa.types.is_string(column.type):
        points = bytes(memoryview(column.buffers()[2])[at[0] : at[-1]]).decode().encode("utf-32-le")
        return np.frombuffer(points, "<u4").reshape(len(column), -1)
    return np.frombuffer(column.buffers()[2], kind, (at[-1] - at[0]) // np.dtype(kind).itemsize, at[0]).reshape(len(column), -1)


def array_map(column: str, out: str, f: Callable[[np.ndarray], np.ndarray], store: str = "double") -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """A map over Arrow batches that replaces one array column; all else passes through. What comes packed or as text leaves as packed doubles."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at = batch.schema.get_field_index(column)
            names, columns = list(batch.schema.names), list(batch.columns)
            made = f(matrix_of(batch.column(at))) if len(batch) else np.zeros((0, 0))
            if store == "half":
                made = made.astype(np.float16).astype(np.float32)
            if pa.types.is_list(columns[at].type):
                columns[at] = lists_of(made, _STORE[store])
            else:
                columns[at] = packed_of(made if store == "double" else made.astype(np.float32), np.float64)
            names[at] = out
            yield pa.RecordBatch.from_arrays(columns, names)

    return run
