"""Texts that lie end to end as code points."""

from __future__ import annotations

import numpy as np
import pyarrow as pa


def code_points(texts: list) -> np.ndarray:
    return np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), np.uint32)


def strings(points: np.ndarray, lengths: np.ndarray) -> pa.Array:
    """An Arrow column of texts of these lengths."""
    if points.max(initial=0) < 128:
        ends = np.concatenate([[0], np.cumsum(lengths)]).astype(np.int32)
        return pa.StringArray.from_buffers(len(lengths), pa.py_buffer(ends), pa.py_buffer(points.astype(np.uint8)))
    text, ends = points.astype("<u4").tobytes().decode("utf-32-le", "surrogatepass"), np.cumsum(lengths).tolist()
    return pa.array([text[e - n : e] for e, n in zip(ends, lengths.tolist())], pa.string())
