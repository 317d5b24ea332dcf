"""CRC-32 of concatenations from the parts' CRC-32 (arithmetic of polynomials modulo the CRC's own)."""

from __future__ import annotations

import numpy as np

#: Fixed value: the reversed polynomial of CRC-32.
POLYNOMIAL = 0xEDB88320


def _times(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Products of polynomials (bit 31 holds x^0)."""
    a, b = np.broadcast_arrays(a.astype(np.uint64), b.astype(np.uint64))
    b, out = b.copy(), np.zeros(a.shape, np.uint64)
    one, poly = np.uint64(1), np.uint64(POLYNOMIAL)
    for bit in range(31, -1, -1):
        out ^= b * (a >> np.uint64(bit) & one)
        b = b >> one ^ poly * (b & one)
    return out


def _steps() -> list[np.ndarray]:
    """x^(8 * 2^k) for k = 0..47."""
    x = np.array([1 << 23], np.uint64)
    out = []
    for _ in range(48):
        out.append(x)
        x = _times(x, x)
    return out


_STEPS = _steps()


def shift(crc: np.ndarray, n_bytes: np.ndarray) -> np.ndarray:
    """What crc becomes after n_bytes more bytes, leaving out those bytes' own part."""
    out = crc.astype(np.uint64)
    n = n_bytes.astype(np.int64)
    k = 0
    while (n >> k).any():
        on = np.flatnonzero(n >> k & 1)
        out[on] = _times(_STEPS[k], out[on])
        k += 1
    return out


def combine(crcs: np.ndarray, sizes: np.ndarray, first: np.ndarray) -> np.ndarray:
    """CRC-32 of each run of parts; first: the runs' first part. sizes in bytes."""
    total = np.cumsum(sizes)
    ends = np.append(first[1:], len(crcs))
    after = np.repeat(total[ends - 1], ends - first) - total
    return np.bitwise_xor.reduceat(shift(crcs, after), first) if len(crcs) else np.zeros(0, np.uint64)
