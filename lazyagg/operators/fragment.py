"""Compressed fragments: hash-sorted runs of states as three columns, each with its own codec."""

from __future__ import annotations

import os
import struct
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

from ..functions import varints
from .kernel import Shape, States, decode, encode

GENERAL = ("snappy", "lz4", "zstd", "gzip", "brotli")


def squeeze(raw: bytes, codec: str | tuple[Callable, Callable]) -> bytes:
    if callable(codec[0]) if isinstance(codec, tuple) else False:
        return codec[0](raw)
    return raw if codec == "none" else pa.Codec("lz4_raw" if codec == "lz4" else codec).compress(raw, asbytes=True)


def unsqueeze(packed: bytes, n: int, codec) -> bytes:
    if isinstance(codec, tuple):
        return codec[1](packed)
    return packed if codec == "none" else pa.Codec("lz4_raw" if codec == "lz4" else codec).decompress(packed, decompressed_size=n, asbytes=True)


@dataclass(frozen=True)
class FragmentCodec:
    """hash: delta or raw; size: rle or raw; payload: a general codec, none, or a (pack, unpack) pair.
    rows=True is the older form: one general codec over interleaved tuples."""

    hash: str = "delta"
    size: str = "rle"
    payload: object = "snappy"
    rows: bool = False

    def __post_init__(self):
        if self.hash not in ("delta", "raw") or self.size not in ("rle", "raw"):
            raise ValueError("unknown column codec")
        if not isinstance(self.payload, tuple) and self.payload not in (*GENERAL, "none"):
            raise ValueError(f"unknown codec {self.payload}")

    @classmethod
    def row_block(cls, codec="snappy") -> FragmentCodec:
        return cls(payload=codec, rows=True)

    @classmethod
    def off(cls) -> FragmentCodec:
        return cls("raw", "raw", "none")


def delta_encode(h: np.ndarray) -> bytes:
    return varints.encode(np.diff(h.astype(np.uint64), prepend=np.uint64(0)))


def delta_decode(raw: bytes, n: int) -> np.ndarray:
    return np.cumsum(varints.decode(raw, n)).astype(np.uint32)


def rle_encode(x: np.ndarray) -> bytes:
    at = np.flatnonzero(np.concatenate([[True], x[1:] != x[:-1]])) if len(x) else np.zeros(0, np.int64)
    runs = np.diff(np.append(at, len(x)))
    return varints.encode(np.stack([x[at], runs], 1).ravel().astype(np.uint64))


def rle_decode(raw: bytes) -> np.ndarray:
    n = int((np.frombuffer(raw, np.uint8) < 128).sum())
    pairs = varints.decode(raw, n).astype(np.int64).reshape(-1, 2)
    return np.repeat(pairs[:, 0], pairs[:, 1])


class Fragment:
    """A packed, hash-sorted run.  Keeps its count, hash range, raw bytes and packed bytes by column."""

    __slots__ = ("codec", "columns", "hi", "lo", "n", "packed", "path", "raw", "shape")

    def __init__(self, s: States, shape: Shape, codec: FragmentCodec):
        size, payload = encode(s, shape)
        self.codec, self.shape, self.n = codec, shape, len(s)
        self.lo, self.hi = (int(s.hash[0]), int(s.hash[-1])) if self.n else (0, 0)
        self.raw = {"hash": 4 * self.n, "size": 4 * self.n, "payload": len(payload)}
        if codec.rows:
            flow = b"".join([s.hash.astype("<u4").tobytes(), size.astype("<u4").tobytes()])
            inter = np.empty(self.n * 8 + len(payload), np.uint8)
            at = np.cumsum(size) - size + 8 * np.arange(self.n)
            head = np.stack([np.frombuffer(flow[: 4 * self.n], np.uint8).reshape(-1, 4), np.frombuffer(flow[4 * self.n :], np.uint8).reshape(-1, 4)], 1).reshape(-1, 8)
            inter[(at[:, None] + np.arange(8)).ravel()] = head.ravel()
            body = np.ones(len(inter), bool)
            body[(at[:, None] + np.arange(8)).ravel()] = False
            inter[body] = np.frombuffer(payload, np.uint8)
            self.columns = {"rows": squeeze(inter.tobytes(), codec.payload)}
        else:
            self.columns = {
                "hash": delta_encode(s.hash) if codec.hash == "delta" else s.hash.astype("<u4").tobytes(),
                "size": rle_encode(size) if codec.size == "rle" else size.astype("<u4").tobytes(),
                "payload": squeeze(payload, codec.payload),
            }
        self.packed, self.path = {k: len(v) for k, v in self.columns.items()}, None

    def spill(self, path: str) -> None:
        """Move the packed columns to a file of this task."""
        with open(path, "wb") as f:
            f.write(b"".join(self.columns.values()))
        self.path, self.columns = path, None

    def load(self) -> dict[str, bytes]:
        if self.path is None:
            return self.columns
        with open(self.path, "rb") as f:
            return {k: f.read(n) for k, n in self.packed.items()}

    def drop(self) -> None:
        if self.path is not None:
            os.unlink(self.path)
            self.path = None

    @property
    def raw_bytes(self) -> int:
        return sum(self.raw.values())

    @property
    def packed_bytes(self) -> int:
        return sum(self.packed.values())

    def states(self) -> States:
        c, columns = self.codec, self.load()
        if c.rows:
            raw = unsqueeze(columns["rows"], self.raw_bytes, c.payload)
            # only the size of a row tells where the next begins; the rest is cut out by arrays
            buf, starts, at, size_at = np.frombuffer(raw, np.uint8), np.empty(self.n, np.int64), 0, struct.Struct("<I").unpack_from
            for k in range(self.n):
                starts[k] = at
                at += 8 + size_at(raw, at + 4)[0]
            place = (starts[:, None] + np.arange(8)).ravel()
            head, body = buf[place].view("<u4").reshape(-1, 2), np.ones(len(buf), bool)
            body[place] = False
            return decode(head[:, 0].astype(np.uint32), head[:, 1].astype(np.int64), buf[body].tobytes(), self.shape)
        hash_ = delta_decode(columns["hash"], self.n) if c.hash == "delta" else np.frombuffer(columns["hash"], "<u4")
        size = rle_decode(columns["size"]) if c.size == "rle" else np.frombuffer(columns["size"], "<u4").astype(np.int64)
        return decode(hash_, size, unsqueeze(columns["payload"], self.raw["payload"], c.payload), self.shape)
