"""Sets of word shingles as sorted 64-bit hashes, made with whole-array operations."""

from __future__ import annotations

import numpy as np
import pandas as pd

_MIX = np.uint64(0x9E3779B97F4A7C15)


def words(text: str) -> list[bytes]:
    """Runs of anything but space and U+0009..U+000D, after lower-casing A-Z: just what bytes methods do."""
    return text.encode().lower().split()


def shingle_sets(texts: list[str], width: int = 5) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of each text; fewer words than `width` are one shingle, none are an empty set."""
    per_text = [words(t) for t in texts]
    flat = [w for ws in per_text for w in ws]
    if not flat:
        return [np.empty(0, dtype=np.int64) for _ in texts]
    codes = pd.util.hash_array(np.array(flat, dtype=object), categorize=False)
    out, at = [], 0
    for ws in per_text:
        own = codes[at : at + len(ws)]
        at += len(ws)
        span = min(width, len(ws))
        if not span:
            out.append(np.empty(0, dtype=np.int64))
            continue
        h = np.full(len(ws) - span + 1, np.uint64(span))
        for k in range(span):
            h = (h ^ own[k : len(ws) - span + 1 + k]) * _MIX
            h ^= h >> np.uint64(29)
        own = h.view(np.int64)
        own.sort()
        out.append(own[np.concatenate(([True], own[1:] != own[:-1]))])
    return out
