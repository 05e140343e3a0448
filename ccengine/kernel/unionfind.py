"""Three interchangeable union-find kernels over positions 0..n-1.

Each takes the number of vertices and two position arrays (the edges) and
returns the root of every vertex, where the root is the smallest position of
its tree. Positions follow the vertex order, so "smallest position" means
"smallest vertex".
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

#: Rows that are worked on at once where a temporary array for all of them can be done without.
PIECE = 1 << 20


def pieces(n: int) -> Iterator[slice]:
    return (slice(start, min(start + PIECE, n)) for start in range(0, n, PIECE))


def position_type(n: int) -> type:
    """Positions below n take 32 bits, if they fit."""
    return np.int32 if n < 1 << 31 else np.int64


def gather(table: np.ndarray, at: np.ndarray) -> np.ndarray:
    """table[at], without a copy of at in 64 bits."""
    out = np.empty(at.size, table.dtype)
    for s in pieces(at.size):
        out[s] = table[at[s]]
    return out


def compact(*sides: np.ndarray) -> tuple[np.ndarray, list[np.ndarray]]:
    """Sorted distinct ids of all sides, and each side as positions in them."""
    ids = np.unique(np.concatenate(sides)) if sides else np.empty(0, np.int64)
    return ids, [np.searchsorted(ids, side) for side in sides]


def jump(parent: np.ndarray) -> np.ndarray:
    """Point every vertex at its root by repeated pointer doubling."""
    while True:
        grand = gather(parent, parent)
        if np.array_equal(grand, parent):
            return parent
        parent = grand


def uf_vector(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Hook the larger root of each edge under the smallest root it meets, jump, drop settled edges, repeat; piece by piece of the edges."""
    parent = np.arange(n, dtype=position_type(n))
    for s in pieces(len(a)):
        x, y = parent[a[s]], parent[b[s]]
        while (open_ := x != y).any():
            x, y = x[open_], y[open_]
            high = np.maximum(x, y)
            np.minimum.at(parent, high, np.minimum(x, y))
            up = parent[high]
            while not np.array_equal(grand := parent[up], up):  # only what was a root a moment ago has moved
                parent[high] = up = grand
            x, y = parent[x], parent[y]
        parent = jump(parent)
    return parent


def find_root(parent: list[int], x: int) -> int:
    """Follow the pointers of x to the vertex that points at itself."""
    while parent[x] != x:
        x = parent[x]
    return x


def uf_plain(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Textbook union by smaller root; stars are made at the end."""
    parent = list(range(n))
    for x, y in zip(a.tolist(), b.tolist()):
        low, high = sorted((find_root(parent, x), find_root(parent, y)))
        parent[high] = low
        # The two entry points skip the path they have just walked.
        parent[x] = parent[y] = low
    return jump(np.array(parent, dtype=np.int64)) if n else np.empty(0, np.int64)


def uf_splice(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Walk both chains together from the side with the larger parent, splicing that side onto the other's parent."""
    parent = list(range(n))
    for x, y in zip(a.tolist(), b.tolist()):
        while (px := parent[x]) != (py := parent[y]):
            if px < py:
                x, y, px, py = y, x, py, px
            parent[x] = py
            if px == x:
                break
            x = px
    return jump(np.array(parent, dtype=np.int64)) if n else np.empty(0, np.int64)


KERNELS = {"vector": uf_vector, "plain": uf_plain, "splice": uf_splice}


def stars(u: np.ndarray, v: np.ndarray, kernel: str = "vector") -> tuple[np.ndarray, np.ndarray]:
    """Vertex ids and root ids of the forest that has the connectivity of the given edges."""
    ids, (a, b) = compact(u, v)
    return ids, ids[KERNELS[kernel](ids.size, a, b)] if ids.size else ids
