"""Packed columns: arrays of integers or doubles as compressed bytes, for messages and tables of whole arrays."""

from __future__ import annotations

import numpy as np
import pyarrow as pa

_ZSTD = pa.Codec("zstd", compression_level=1)


def pack(values: np.ndarray) -> bytes:
    """64-bit values by byte planes, compressed; leading planes that are all zero are left out."""
    values = np.ascontiguousarray(values).view(np.uint64)
    n = len(values)
    planes = max(1, -(-int(values.max(initial=0)).bit_length() // 8))
    rows = np.ascontiguousarray(values.view(np.uint8).reshape(n, 8)[:, :planes].T)
    return n.to_bytes(7, "little") + bytes([planes]) + (_ZSTD.compress(rows.tobytes(), asbytes=True) if n else b"")


def unpack(data: bytes, kind=np.int64) -> np.ndarray:
    n, planes = int.from_bytes(data[:7], "little"), data[7]
    out = np.zeros((n, 8), np.uint8)
    if n:
        out[:, :planes] = np.frombuffer(_ZSTD.decompress(data[8:], decompressed_size=planes * n), np.uint8).reshape(planes, n).T
    return out.reshape(-1).view(kind)


def pack_sorted(keys: np.ndarray) -> bytes:
    return pack(np.diff(keys, prepend=keys.dtype.type(0)))


def unpack_sorted(data: bytes, kind=np.uint64) -> np.ndarray:
    return np.cumsum(unpack(data, kind), dtype=kind)


def pack_flags(flags: np.ndarray) -> bytes:
    return pack(np.concatenate([[len(flags)], np.packbits(flags)]).astype(np.int64))


def unpack_flags(data: bytes) -> np.ndarray:
    got = unpack(data)
    return np.unpackbits(got[1:].astype(np.uint8), count=int(got[0])).astype(bool)
