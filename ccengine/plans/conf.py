"""Settings of a run, with every variant of the method as a preset."""

from __future__ import annotations

import math
from dataclasses import dataclass, replace

CHOICES = {
    "kernel": ("vector", "plain", "splice"),
    "rebalance": ("every", "initial", "never"),
    "pre_reduce": ("buf", "uf", "none"),
    "resend": ("inner", "any", "none"),
    "termination": ("count", "compare"),
    "change": ("known", "pointer"),
    "color": ("xx", "portable"),
}


@dataclass(frozen=True)
class CCConf:
    """rho: owners; None chooses them from the size of the forest (chosen_rho).

    chunk_rows bounds the edges that one local forest is made from. layer_rows:
    an owner archives local roots that have come under another one as soon as
    they are more than these and than those that are left. max_rounds
    raises instead of returning labels that aren't settled. compare stops on
    equal edge sets instead of on the counters. change="pointer" is the rule of
    change as first described: a pointer that was forgotten counts as changed
    when it comes again, so that runs with discarding don't end; for study only.
    """

    rho: int | None = None
    kernel: str = "vector"
    rebalance: str = "every"
    pre_reduce: str = "buf"
    exclude_unchanged: bool = True
    discard_outer: bool = True
    resend: str = "inner"
    termination: str = "count"
    change: str = "known"
    color: str = "xx"
    chunk_rows: int = 4_000_000
    rows_per_owner: int = 2_000_000
    most_rows_per_owner: int = 64_000_000
    layer_rows: int = 10_000
    max_rounds: int = 200
    nulls: str = "drop"

    def __post_init__(self):
        for name, allowed in CHOICES.items():
            if getattr(self, name) not in allowed:
                raise ValueError(f"{name} must be one of {allowed}, not {getattr(self, name)!r}")
        if self.rho is not None and self.rho < 1:
            raise ValueError("rho must be at least 1")
        if self.chunk_rows < 1:
            raise ValueError("chunk_rows must be at least 1")

    def chosen_rho(self, rows: int) -> int:
        """Owners for a forest of so many edges: rows_per_owner each.

        No more than the cube root of the edges, where both terms of the bound
        on a vertex's children are alike, unless an owner would then hold more
        than most_rows_per_owner.
        """
        most = max(math.ceil(rows ** (1 / 3)), math.ceil(rows / self.most_rows_per_owner))
        return max(1, min(math.ceil(rows / self.rows_per_owner), most))

    def but(self, **changes) -> CCConf:
        return replace(self, **changes)


#: The ablations; settings that are left open stay at their defaults.
VARIANTS: dict[str, dict] = {
    "original": {},
    "no_balance": {"rebalance": "never", "pre_reduce": "uf"},
    "balance_initial": {"rebalance": "initial"},
    "no_balance_no_exclude": {"rebalance": "never", "pre_reduce": "uf", "exclude_unchanged": False},
    "balance_no_exclude": {"exclude_unchanged": False},
    "no_balance_no_discard": {"rebalance": "never", "pre_reduce": "uf", "discard_outer": False},
    "balance_no_discard": {"discard_outer": False},
    "pre_plain": {"pre_reduce": "uf"},
    "pre_none": {"pre_reduce": "none"},
    "kernel_plain": {"kernel": "plain"},
    "kernel_splice": {"kernel": "splice"},
    "small_chunks": {"chunk_rows": 100},
    "rho_2": {"rho": 2},
    "rho_10": {"rho": 10},
    "rho_16": {"rho": 16},
    "terminate_compare": {"termination": "compare"},
    "resend_any": {"resend": "any"},
    "rho_1": {"rho": 1},
    "color_portable": {"color": "portable"},
    "auto_rho": {"rho": None, "rows_per_owner": 500},
}

#: Compared systems that are this engine under other settings.
AGNOSTIC = {"rebalance": "never", "pre_reduce": "uf", "exclude_unchanged": False, "discard_outer": False}
INITIAL_BALANCE = {"rebalance": "initial"}
