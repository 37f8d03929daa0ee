"""Bytes that live objects take beside their serialized form: pointer, size class and allocator header."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

POINTER, HEADER, CLASS = 8, 8, 16


def live_bytes(size: int) -> int:
    """Heap bytes of one record: its size with a header, rounded up to a size class."""
    return -(-(size + HEADER) // CLASS) * CLASS


def live_object_bytes(key_len: Column, val_len: Column, layout: str, slot: Column | None = None) -> Column:
    """serialized: varint length, key, value.  pointer: pointer and rounded record.  inline: the widest slot."""
    size = key_len + val_len
    if layout == "serialized":
        return size + F.when(key_len < 128, 1).otherwise(2)
    if layout == "pointer":
        return F.lit(POINTER) + F.ceil((size + HEADER) / CLASS) * CLASS
    if layout == "inline":
        return slot if slot is not None else F.max(size)
    raise ValueError(f"unknown layout {layout}")
