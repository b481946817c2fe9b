"""CRC-32C of many byte strings at once with numpy, and the masked form that record files keep."""

from __future__ import annotations

from functools import lru_cache

import numpy as np

# The reflected Castagnoli polynomial; the constant that masks a stored checksum.
POLYNOMIAL, MASK_DELTA = 0x82F63B78, 0xA282EAD8
LANE = 64


def _byte_table() -> np.ndarray:
    t = np.arange(256, dtype=np.uint32)
    for _ in range(8):
        t = (t >> np.uint32(1)) ^ np.where(t & np.uint32(1), np.uint32(POLYNOMIAL), np.uint32(0)).astype(np.uint32)
    return t


TABLE = _byte_table()


def _apply(op: np.ndarray, x: np.ndarray) -> np.ndarray:
    return op[0][x & np.uint32(255)] ^ op[1][(x >> np.uint32(8)) & np.uint32(255)] ^ op[2][(x >> np.uint32(16)) & np.uint32(255)] ^ op[3][x >> np.uint32(24)]


@lru_cache(maxsize=64)
def _zeros(power: int) -> np.ndarray:
    """What 2**power zero bytes do to a register, as a table for each of its four bytes."""
    if power:
        half = _zeros(power - 1)
        return np.stack([_apply(half, half[k]) for k in range(4)])
    x = [np.arange(256, dtype=np.uint32) << np.uint32(8 * k) for k in range(4)]
    return np.stack([TABLE[v & np.uint32(255)] ^ (v >> np.uint32(8)) for v in x])


def _shift(x: np.ndarray, n_bytes: np.ndarray) -> np.ndarray:
    x, power = x.copy(), 0
    while (left := n_bytes >> power).any():
        on = (left & 1).astype(bool)
        x[on] = _apply(_zeros(power), x[on])
        power += 1
    return x


def crc32c_many(parts: list[bytes]) -> np.ndarray:
    """The CRC-32C of each byte string."""
    if not parts:
        return np.zeros(0, np.uint32)
    lengths = np.fromiter(map(len, parts), np.int64, len(parts))
    lanes = np.maximum(1, -(-lengths // LANE))
    ends = np.cumsum(lanes)
    padded = b"".join([bytes(int(n) * LANE - len(p)) + p for n, p in zip(lanes, parts)])
    data = np.ascontiguousarray(np.frombuffer(padded, np.uint8).reshape(-1, LANE).T)
    reg = np.zeros(data.shape[1], np.uint32)
    for row in data:
        reg = TABLE[(reg ^ row) & np.uint32(255)] ^ (reg >> np.uint32(8))
    after = np.repeat(ends, lanes) - 1 - np.arange(len(reg))
    whole = np.bitwise_xor.reduceat(_shift(reg, after * LANE), ends - lanes)
    return whole ^ _shift(np.full(len(parts), 0xFFFFFFFF, np.uint32), lengths) ^ np.uint32(0xFFFFFFFF)


def masked(crc: np.ndarray) -> np.ndarray:
    return ((crc >> np.uint32(15)) | (crc << np.uint32(17))) + np.uint32(MASK_DELTA)
