"""Two lossy coders to compare with: a fixed number of bits for every block, and a bound for every error."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from ..functions import kernel

# ---- fixed rate: 4 x 4 blocks, common exponent, integer lifting, bit planes up to the budget ---------------

_ORDER = sorted(range(16), key=lambda p: (p // 4 + p % 4, p // 4 * p // 4 + (p % 4) ** 2, p))  # low frequencies first
_FRACTION = 40  # bits of the integers that stand for a block
_EXPONENT_BITS = 12
_MASK = np.int64(0x2AAAAAAAAAAAAAAA)


def _lift(v: np.ndarray, axis: int) -> None:
    """Forward lifted transform of four values along an axis, in place; each step can be undone up to a lost low bit."""
    x, y, z, w = (np.take(v, k, axis) for k in range(4))
    x = (x + w) >> 1
    w = w - x
    z = (z + y) >> 1
    y = y - z
    x = (x + z) >> 1
    z = z - x
    w = (w + y) >> 1
    y = y - w
    w = w + (y >> 1)
    y = y - (w >> 1)
    for k, part in enumerate((x, y, z, w)):
        v[(slice(None),) * axis + (k,)] = part


def _unlift(v: np.ndarray, axis: int) -> None:
    x, y, z, w = (np.take(v, k, axis) for k in range(4))
    y = y + (w >> 1)
    w = w - (y >> 1)
    y = y + w
    w = (w << 1) - y
    z = z + x
    x = (x << 1) - z
    y = y + z
    z = (z << 1) - y
    w = w + x
    x = (x << 1) - w
    for k, part in enumerate((x, y, z, w)):
        v[(slice(None),) * axis + (k,)] = part


def _lifted(cells: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Exponents, and coefficients of 4 x 4 blocks in their order as integers without sign bits."""
    top = np.abs(cells).max(axis=1)
    exponent = np.where(top > 0, np.ceil(np.log2(np.where(top > 0, top, 1))) + 1, -1000).astype(int)
    scale = np.where(top > 0, np.ldexp(1.0, _FRACTION - np.where(top > 0, exponent, 0)), 0)
    v = (cells * scale[:, None]).astype(np.int64).reshape(-1, 4, 4)
    _lift(v, 2)
    _lift(v, 1)
    return np.maximum(exponent, -1000), ((v.reshape(-1, 16)[:, _ORDER] + _MASK) ^ _MASK).astype(np.uint64)


def _unlifted(exponent: np.ndarray, u: np.ndarray) -> np.ndarray:
    v = np.empty((len(u), 16), np.int64)
    v[:, _ORDER] = (u.astype(np.int64) ^ _MASK) - _MASK
    v = v.reshape(-1, 4, 4)
    _unlift(v, 1)
    _unlift(v, 2)
    return np.where(exponent[:, None] > -1000, v.reshape(-1, 16) * np.ldexp(1.0, exponent - _FRACTION)[:, None], 0.0)


def fixed_rate_encode(cells: np.ndarray, bits: int) -> list[bytes]:
    """Each 4 x 4 block in exactly `bits` bits (rounded up to bytes): exponent, then bit planes from the highest."""
    exponent, u = _lifted(cells)
    planes = range(_FRACTION, -1, -1)
    stream = np.concatenate([((u >> np.uint64(p)) & np.uint64(1)).astype(np.uint8) for p in planes], axis=1)
    head = ((exponent + 2048)[:, None] >> np.arange(_EXPONENT_BITS - 1, -1, -1)) & 1
    packed = np.packbits(np.concatenate([head.astype(np.uint8), stream], axis=1)[:, :bits], axis=1)
    return [r.tobytes() for r in packed]


def fixed_rate_decode(coded: list[bytes], bits: int) -> np.ndarray:
    raw = np.unpackbits(np.frombuffer(b"".join(coded), np.uint8).reshape(len(coded), -1), axis=1)[:, :bits]
    exponent = (raw[:, :_EXPONENT_BITS].astype(int) << np.arange(_EXPONENT_BITS - 1, -1, -1)).sum(axis=1) - 2048
    u = np.zeros((len(coded), 16), np.uint64)
    for k, p in enumerate(range(_FRACTION, -1, -1)):
        part = raw[:, _EXPONENT_BITS + 16 * k : _EXPONENT_BITS + 16 * (k + 1)]
        u[:, : part.shape[1]] |= part.astype(np.uint64) << np.uint64(p)
    return _unlifted(exponent, u)


def fixed_rate_cut(cells: np.ndarray, bits: int) -> np.ndarray:
    """What decoding gives for 4 x 4 blocks in `bits` bits, without making the bits: the planes that fit are kept by a mask for each place."""
    exponent, u = _lifted(cells)
    whole, more = divmod(bits - _EXPONENT_BITS, 16)
    kept = np.minimum(whole + (np.arange(16) < more), _FRACTION + 1)
    masks = [((1 << int(k)) - 1) << (_FRACTION + 1 - int(k)) for k in kept]
    return _unlifted(exponent, u & np.array(masks, np.uint64))


def fixed_rate_blocks(cells: np.ndarray, bits: int, block: int = 8) -> np.ndarray:
    """Round trip of larger blocks by their 4 x 4 parts."""
    parts = kernel.blocks_of(cells.reshape(-1, block, block), 4)
    return kernel.planes_of(fixed_rate_cut(parts, bits), block, block, 4).reshape(len(cells), -1)


def fixed_rate_pack(blocks: DataFrame, bits: int) -> DataFrame:
    """4 x 4 blocks to `coded`, a binary of the budget's size."""

    def run(batches):
        for batch in batches:
            at = batch.schema.get_field_index("cells")
            columns, names = list(batch.columns), list(batch.schema.names)
            columns[at], names[at] = pa.array(fixed_rate_encode(kernel.matrix_of(batch.column(at)), bits) if len(batch) else [], pa.binary()), "coded"
            yield pa.RecordBatch.from_arrays(columns, names)

    return blocks.mapInArrow(run, T.StructType([T.StructField("coded", T.BinaryType()) if c.name == "cells" else c for c in blocks.schema.fields]))


def fixed_rate_roundtrip(blocks: DataFrame, bits: int, block: int = 8) -> DataFrame:
    return blocks.mapInArrow(kernel.array_map("cells", "cells", lambda m: fixed_rate_blocks(m, bits, block)), blocks.schema)


def matched_bits(keep: int) -> int:
    """Bits for 16 values at the ratio of a corner codec that keeps keep^2 of 64 float32 values."""
    return 8 * keep * keep


# ---- error bounded: predict from decoded neighbours, quantise what is left ----------------------------------


def error_bounded_encode(planes: np.ndarray, eps: float, levels: int = 1 << 15) -> tuple[np.ndarray, np.ndarray]:
    """Codes (0: stored as it is) and decoded planes, all planes of a batch at once. No error exceeds eps."""
    n, h, w = planes.shape
    decoded = np.zeros((n, h + 1, w + 1))
    codes = np.zeros((n, h, w), np.int32)
    for y in range(h):
        for x in range(w):
            guess = decoded[:, y, x + 1] + decoded[:, y + 1, x] - decoded[:, y, x]
            with np.errstate(over="ignore", invalid="ignore"):
                step = np.rint((planes[:, y, x] - guess) / (2 * eps))
                value = guess + 2 * eps * step
                ok = (np.abs(step) < levels) & (np.abs(value - planes[:, y, x]) <= eps)
            codes[:, y, x] = np.where(ok, np.where(ok, step, 0) + levels, 0)
            decoded[:, y + 1, x + 1] = np.where(ok, value, planes[:, y, x])
    return codes, decoded[:, 1:, 1:]


def error_bounded_decode(codes: np.ndarray, planes: np.ndarray, eps: float, levels: int = 1 << 15) -> np.ndarray:
    """From codes, and the values stored as they are (read from planes where the code is 0)."""
    n, h, w = codes.shape
    decoded = np.zeros((n, h + 1, w + 1))
    for y in range(h):
        for x in range(w):
            guess = decoded[:, y, x + 1] + decoded[:, y + 1, x] - decoded[:, y, x]
            decoded[:, y + 1, x + 1] = np.where(codes[:, y, x] > 0, guess + 2 * eps * (codes[:, y, x] - levels), planes[:, y, x])
    return decoded[:, 1:, 1:]


def error_bounded_roundtrip(blocks: DataFrame, eps: float, block: int = 8) -> DataFrame:
    """Block by block, so that a block needs no other row."""
    return blocks.mapInArrow(kernel.array_map("cells", "cells", lambda m: error_bounded_encode(m.reshape(-1, block, block), eps)[1].reshape(len(m), -1)), blocks.schema)
