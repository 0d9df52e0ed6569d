"""Arrays of whole numbers packed for the network and for disk."""

from __future__ import annotations

import numpy as np
import zstandard


def pack(ascending: np.ndarray) -> bytes:
    """An array, ascending at best, as differences, transposed by byte significance and compressed."""
    steps = np.diff(ascending, prepend=np.int64(0))
    return zstandard.ZstdCompressor(level=1).compress(np.ascontiguousarray(steps.view(np.uint8).reshape(-1, 8).T).tobytes())


def unpack(data: bytes) -> np.ndarray:
    planes = np.frombuffer(zstandard.ZstdDecompressor().decompress(data), np.uint8)
    return np.cumsum(np.ascontiguousarray(planes.reshape(8, -1).T).reshape(-1).view(np.int64))


def entries(data: bytes) -> int:
    return zstandard.frame_content_size(data) // 8


def ranges(start: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """The positions of all ranges one after another."""
    ends = np.cumsum(sizes)
    return np.arange(ends[-1] if len(ends) else 0) + np.repeat(start - (ends - sizes), sizes)
