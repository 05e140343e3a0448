"""One balanced union-find on the local graph of one owner, and what it has to tell the others."""

from __future__ import annotations

import time
from dataclasses import dataclass

import numpy as np

from ccengine.kernel.rebalance import balanced_parents, local_roots
from ccengine.kernel.unionfind import KERNELS, gather, pieces, position_type

ENDS = ("u", "v", "xu", "xv")


class Rows:
    """Columns that grow batch by batch; what isn't filled yet takes no memory."""

    def __init__(self, names: tuple[str, ...], kinds: tuple[type, ...]):
        self.n, self.held = 0, {name: np.empty(0, kind) for name, kind in zip(names, kinds)}

    def add(self, *columns: np.ndarray) -> None:
        end = self.n + columns[0].size
        for name, column in zip(self.held, columns):
            if end > self.held[name].size:
                room = np.empty(max(end, 2 * self.held[name].size, 1 << 12), self.held[name].dtype)
                room[: self.n] = self.held[name][: self.n]
                self.held[name] = room
            self.held[name][self.n : end] = column
        self.n = end

    def take(self) -> dict[str, np.ndarray]:
        """The columns; nothing is kept here."""
        out = {name: column[: self.n] for name, column in self.held.items()}
        self.n, self.held = 0, {name: np.empty(0, column.dtype) for name, column in self.held.items()}
        return out


@dataclass
class LocalTree:
    """ids[i] has color[i] and points at ids[parent[i]]; lead[i] is the position of its local root."""

    ids: np.ndarray
    color: np.ndarray
    parent: np.ndarray
    lead: np.ndarray


def _distinct(*sides: np.ndarray) -> np.ndarray:
    """Sorted distinct ids: side by side, then of all."""
    def one(x: np.ndarray) -> np.ndarray:
        x.sort()
        first = np.ones(x.size, bool)
        np.not_equal(x[1:], x[:-1], out=first[1:])
        return x[first]

    return one(np.concatenate([one(side.copy()) for side in sides]))


def _indexed(edges: list[dict]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Ids, their colors, and both ends of all edges as positions. The parts of edges (u, v, xu, xv) are taken out of their dicts."""
    total = sum(part["u"].size for part in edges)
    ids = _distinct(*(part[end] for end in ("u", "v") for part in edges))
    color = np.empty(ids.size, np.result_type(*(part["xu"] for part in edges)))
    ends = []
    for end in ("v", "u"):
        at, start = np.empty(total, position_type(ids.size)), 0
        for part in edges:
            side, tint = part.pop(end), part.pop(f"x{end}")
            for s in pieces(side.size):
                spot = np.searchsorted(ids, side[s])
                color[spot] = tint[s]
                at[start + s.start : start + s.stop] = spot
            start += side.size
            del side, tint
        ends.append(at)
    return ids, color, ends[1], ends[0]


def _tree(ids, color, a, b, kernel: str, balance: bool, clock: list | None = None) -> LocalTree:
    root = KERNELS[kernel](ids.size, a, b)
    told = [time.perf_counter()]
    lead = local_roots(root, color)
    tree = LocalTree(ids, color, balanced_parents(root, lead) if balance else root, lead)
    if clock is not None:
        clock += [*told, time.perf_counter()]
    return tree


def tree_of(u, v, xu, xv, kernel: str, balance: bool) -> LocalTree:
    """Union-find over the edges (u, v) whose ends have the colors xu and xv, then rebalancing if asked for."""
    return tree_of_rows({"u": u, "v": v, "xu": xu, "xv": xv}, kernel, balance)


def tree_of_rows(edges: dict, kernel: str, balance: bool) -> LocalTree:
    """As tree_of; the columns are taken out of edges, so that they go as soon as they are known by position."""
    return _tree(*_indexed([edges]), kernel, balance)


def forest_edges(tree: LocalTree) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Tree edges (u, parent, colors); a vertex that stands alone is told as a loop, so that it isn't lost."""
    n = tree.ids.size
    alone = np.ones(n, bool)
    moved = tree.parent != np.arange(n, dtype=tree.parent.dtype)
    alone[moved] = False
    alone[tree.parent[moved]] = False
    at = np.flatnonzero(moved | alone)
    to = tree.parent[at]
    return tree.ids[at], tree.ids[to], tree.color[at], tree.color[to]


@dataclass
class Options:
    """change: an edge has changed if it was neither held nor received (known), or, as first described, if the pointer differs (pointer)."""

    kernel: str
    balance: bool
    exclude: bool
    discard: bool
    resend: str
    change: str = "known"


@dataclass
class Work:
    """What an owner has found in a round, by position in its tree.

    inner: the vertices that live here; lead: its local roots, of any color;
    moved: those that point at another one; keep: those whose pointers are
    held. The pointers of msg go to the owners to.
    """

    tree: LocalTree
    inner: np.ndarray
    lead: np.ndarray
    moved: np.ndarray
    keep: np.ndarray
    msg: np.ndarray
    to: np.ndarray
    counters: dict

    def pointers(self, at: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        up = self.tree.parent[at]
        return self.tree.ids[at], self.tree.ids[up], self.tree.color[at], self.tree.color[up]


def owner_step(pid: int, state, inbox, opt: Options) -> tuple[dict, dict, dict]:
    """owner_work() with everything told at once.

    Returns the pointers to be held (v, p, xv, xp, with a, the local root of v
    in its own color, and inner), the messages with their addressees, and the
    counters of the round.
    """
    work = owner_work(pid, {end: state[name] for end, name in zip(ENDS, ("v", "p", "xv", "xp"))}, dict(inbox), opt)
    keep = np.flatnonzero(work.keep)
    held = dict(zip(("v", "p", "xv", "xp"), work.pointers(keep))) | {"a": work.tree.ids[work.tree.lead[keep]], "inner": work.inner[keep]}
    return held, dict(zip(ENDS, work.pointers(work.msg))) | {"dest": work.to}, work.counters


def owner_work(pid: int, state: dict, inbox: dict, opt: Options) -> Work:
    """The work of one owner in one round.

    state: arrays u, v, xu, xv of the pointers held (u at v); inbox: the same of
    the edges received, and if ends were replaced by the local roots that they
    hang under, raw, which is false for such edges. Both are emptied: an edge
    takes two positions of 32 bits from then on, and no array is made for all
    edges where one for a piece of them does.

    A tree edge counts as changed if it is neither in the inbox nor among the
    pointers held before. Spanning edges are sent when they are changed or when
    their source is a local root that lives here (or any local root, by option).
    """
    clock = [time.perf_counter()]
    began = time.time()
    kept, raw = state["u"].size, inbox.get("raw")
    arrays = sum(x.nbytes for part in (state, inbox) for x in part.values())
    ids, color, a, b = _indexed([state, inbox])
    tree = _tree(ids, color, a, b, opt.kernel, opt.balance, clock)
    parent, here = tree.parent, np.arange(ids.size, dtype=tree.parent.dtype)
    moved, lead, inner = parent != here, tree.lead == here, color == pid
    spans = moved & ~(inner & gather(inner, parent))
    before = here
    outer = 0
    for s in pieces(kept):
        before[a[s]] = b[s]
        outer += np.count_nonzero(~inner[a[s]] & (a[s] != b[s]))
    differs = parent != before
    del before, here
    changed = moved & differs
    keep = inner if opt.discard else np.ones(ids.size, bool)
    shifted = np.count_nonzero(differs & keep)
    for s in pieces(a.size - kept):
        x, y = a[kept:][s], b[kept:][s]
        outer += np.count_nonzero(~inner[x])
        if opt.change == "known":
            same = parent[x] == y
            changed[x[same if raw is None else same & raw[s]]] = False

    received, arrays = a.size - kept, max(arrays + 2 * ids.nbytes, a.nbytes + b.nbytes + sum(x.nbytes for x in (ids, color, parent, tree.lead)))
    del a, b
    if opt.exclude:
        send = spans & (changed | (lead & inner if opt.resend == "inner" else lead if opt.resend == "any" else False))
    else:
        send = spans
    src = np.flatnonzero(send).astype(parent.dtype)
    dst = gather(parent, src)
    two = gather(color, src) != gather(color, dst)
    to = np.concatenate((gather(color, src), gather(color, dst[two])))
    msg = np.concatenate((src, src[two]))
    away = to != pid
    msg, to = msg[away], to[away]
    clock.append(time.perf_counter())
    ms = [int(1000 * (y - x)) for x, y in zip(clock, clock[1:])]
    counters = {
        "sent": int(to.size), "received": int(received), "changed": int(np.count_nonzero(changed & spans)), "moved": int(shifted),
        "outer_edges": int(outer), "inner_rows": int(np.count_nonzero(inner)),
        "children": int(np.bincount(parent[moved], minlength=1).max()) if moved.any() else 0,
        "began_ms": int(began * 1000), "busy_ms": sum(ms), "find_ms": ms[0], "balance_ms": ms[1], "pick_ms": ms[2], "peak_bytes": int(arrays),
    }
    return Work(tree, inner, lead, moved, keep, msg, to, counters)


def final_labels(v: np.ndarray, p: np.ndarray) -> np.ndarray:
    """Labels of the vertices v whose pointers are p, by local steps only; a parent that isn't held here is a root."""
    order = np.argsort(v, kind="stable")
    sv, label = v[order], p.copy()
    while sv.size:
        spot = np.minimum(np.searchsorted(sv, label), sv.size - 1)
        nxt = np.where(sv[spot] == label, p[order][spot], label)
        if np.array_equal(nxt, label):
            break
        label = nxt
    return label
