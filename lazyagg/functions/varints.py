"""Variable-length integers over numpy arrays: seven bits a byte, low bits first, zigzag for signed values."""

from __future__ import annotations

import numpy as np

U = np.uint64


def zigzag(x: np.ndarray) -> np.ndarray:
    x = x.astype(np.int64)
    return ((x << 1) ^ (x >> 63)).view(U)


def unzigzag(x: np.ndarray) -> np.ndarray:
    return (x >> U(1)).view(np.int64) ^ -(x & U(1)).view(np.int64)


def sizes(x: np.ndarray) -> np.ndarray:
    n = np.ones(len(x), np.int64)
    for k in range(1, 10):
        n += x >= U(1 << (7 * k))
    return n


def put(buf: np.ndarray, at: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Write x at the given places; the places after them."""
    at, x = at.copy(), x.astype(U)
    live = np.arange(len(x))
    while len(live):
        more = x[live] >= U(128)
        buf[at[live]] = (x[live] & U(127)).astype(np.uint8) | (more.astype(np.uint8) << 7)
        at[live] += 1
        x[live] >>= U(7)
        live = live[more]
    return at


def get(buf: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Values at the given places, and the places after them."""
    at, x, shift = at.copy(), np.zeros(len(at), U), 0
    live = np.arange(len(at))
    while len(live):
        b = buf[at[live]]
        x[live] |= (b & 127).astype(U) << U(shift)
        at[live] += 1
        live, shift = live[b >= 128], shift + 7
    return x, at


def encode(x: np.ndarray) -> bytes:
    x = x.astype(U)
    n = sizes(x)
    buf = np.empty(int(n.sum()), np.uint8)
    put(buf, np.cumsum(n) - n, x)
    return buf.tobytes()


def decode(raw: bytes, n: int) -> np.ndarray:
    """n values in a row; the ends are the bytes without the high bit."""
    buf = np.frombuffer(raw, np.uint8)
    end = np.flatnonzero(buf < 128)[:n]
    return get(buf, np.concatenate([[0], end[:-1] + 1]) if n else np.zeros(0, np.int64))[0]
