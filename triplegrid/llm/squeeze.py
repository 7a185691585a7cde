"""Arrays of numbers as compressed bytes: byte planes side by side, empty high planes left out."""

from __future__ import annotations

import ctypes
import struct

import numpy as np
import pyarrow as pa
import zstandard


def release() -> None:
    """Give freed memory back to the system: a worker that idles or changes stage keeps none of the last batch's arrays."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)


def squeeze(*arrays: np.ndarray) -> bytes:
    out, pack = [struct.pack("<I", len(arrays))], zstandard.ZstdCompressor(level=1)
    for a in arrays:
        a = np.ascontiguousarray(a)
        planes = a.view(np.uint8).reshape(len(a), a.itemsize).T if len(a) else np.zeros((0, 0), np.uint8)
        used = len(planes)
        while used and a.dtype.kind in "ui" and not planes[used - 1].any():
            used -= 1
        body = pack.compress(np.ascontiguousarray(planes[:used]).tobytes())
        out.append(struct.pack("<4sQIQ", a.dtype.str[1:].encode(), len(a), used, len(body)))
        out.append(body)
    return b"".join(out)


def unsqueeze(blob) -> list[np.ndarray]:
    view = memoryview(blob)
    (n,), at, out, unpack = struct.unpack_from("<I", view), 4, [], zstandard.ZstdDecompressor()
    for _ in range(n):
        kind, size, used, length = struct.unpack_from("<4sQIQ", view, at)
        at += struct.calcsize("<4sQIQ")
        dtype = np.dtype("<" + kind.rstrip(b"\0").decode())
        planes = np.zeros((dtype.itemsize, size), np.uint8)
        planes[:used] = np.frombuffer(unpack.decompress(view[at : at + length]), np.uint8).reshape(used, size) if size else 0
        out.append(np.ascontiguousarray(planes.T).reshape(-1).view(dtype))
        at += length
    return out
