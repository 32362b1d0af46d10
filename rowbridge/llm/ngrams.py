"""Hashed character n-grams of whole texts and the sparse-row helpers of the two text classifiers."""

from __future__ import annotations

import numpy as np

M = np.uint64(0x9E3779B97F4A7C15)


def char_ngrams(text: str | None, sizes: tuple[int, ...], bits: int) -> np.ndarray:
    """Distinct hashed n-grams of the lower-cased text, runs of white space as one space; a text of no characters has none."""
    if not text:
        return np.zeros(0, np.uint32)
    points = np.frombuffer((" " + " ".join(text.lower().split()) + " ").encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
    found = []
    for n in sizes:
        if len(points) < n:
            continue
        h = np.full(len(points) - n + 1, n, np.uint64)
        for j in range(n):
            h = (h + points[j : len(points) - n + 1 + j]) * M
            h ^= h >> np.uint64(29)
        found.append((h >> np.uint64(64 - bits)).astype(np.uint32))
    return np.unique(np.concatenate(found)) if found else np.zeros(0, np.uint32)


def row_sums(values: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """Sums of the runs that begin at starts (one longer than the rows); empty runs give 0."""
    full = starts[1:] > starts[:-1]
    out = np.zeros(len(starts) - 1)
    if full.any():
        out[full] = np.add.reduceat(values, starts[:-1][full], dtype=np.float64)
    return out


def sigmoid(x):
    return 1 / (1 + np.exp(-np.clip(x, -500, 500)))
