"""Which strategies the information allows, and which is expected to touch the fewest rows."""

from __future__ import annotations

from .cost import Sizes, intermediate_rows
from .spec import Info

#: strategy -> (statistics of R1, index on R1, statistics of R2, index on R2)
NEEDS = {
    "full_join": ("NONE", False, "NONE", False),
    "rejection": ("NONE", True, "FULL", True),
    "weighted_stream": ("NONE", False, "FULL", True),
    "grouped": ("NONE", False, "FULL", False),
    "freq_partition": ("NONE", False, "PARTIAL", False),
    "indexed_hi": ("NONE", False, "PARTIAL", True),
    "count_matched": ("NONE", False, "FULL", False),
    "hybrid_count": ("NONE", False, "PARTIAL", False),
}


def feasible(info1: Info, info2: Info) -> list[str]:
    """What needs less information stays possible with more."""
    return [
        s for s, (s1, i1, s2, i2) in NEEDS.items()
        if info1.has(s1) and info2.has(s2) and info1.indexed >= i1 and info2.indexed >= i2
    ]


def expected_rows(strategy: str, s: Sizes, r: int) -> float:
    """Rows scanned and made: scans of R1 and R2 as the strategy needs them, and its intermediate rows."""
    scans = {"full_join": s.n1 + s.n2, "rejection": 0, "weighted_stream": s.n1, "indexed_hi": s.n1 + s.n2}.get(strategy, s.n1 + s.n2)
    return scans + intermediate_rows(strategy, s, r)


def choose(info1: Info, info2: Info, s: Sizes, r: int) -> str:
    """The feasible strategy with the fewest expected rows; ties go to the one that needs less."""
    options = feasible(info1, info2)
    if not info2.has("FULL") and s.n2 + s.n1 < s.n and "count_matched" not in options:
        options.append("count_matched")  # one count of R2 buys the statistics
    return min(options, key=lambda name: (expected_rows(name, s, r), list(NEEDS).index(name)))


def orient(info1: Info, info2: Info) -> bool:
    """Whether to swap the operands so that the side with information is R2."""
    rank = lambda i: (i.stats != "NONE", i.indexed, i.stats == "FULL")
    return rank(info1) > rank(info2)
