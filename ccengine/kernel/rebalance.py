"""From stars to balanced trees: vertex -> local root of its color -> root."""

from __future__ import annotations

import numpy as np

from ccengine.kernel.unionfind import gather


def local_roots(root: np.ndarray, color: np.ndarray) -> np.ndarray:
    """For each position, the smallest position with the same root and the same color."""
    lead, least = np.empty_like(root), np.empty_like(root)
    if not root.size:
        return lead
    narrow = color.astype(np.int16) if 0 <= color.min() and color.max() < 1 << 15 else color  # sorted by digits
    order = np.argsort(narrow, kind="stable").astype(root.dtype)
    ends = np.flatnonzero(np.diff(gather(narrow, order))) + 1
    for start, end in zip([0, *ends.tolist()], [*ends.tolist(), root.size]):
        own = order[start:end]
        under = root[own]
        least[under[::-1]] = own[::-1]  # the last one written is the smallest
        lead[own] = least[under]
    return lead


def balanced_parents(root: np.ndarray, lead: np.ndarray) -> np.ndarray:
    """Local roots hang under the root, all others under their local root."""
    return np.where(lead == np.arange(root.size, dtype=lead.dtype), root, lead)
