"""Closed-form bounds on decompositions, reductions and cliques; relations between options."""

from __future__ import annotations

from functools import lru_cache
from math import comb

from .planner import OPTIONS, CoverOption, VariableGraph, maximal_cliques, partial_cliques


@lru_cache(maxsize=None)
def stirling2(n: int, k: int) -> int:
    """Ways to split n things into k non-empty groups."""
    if n == k:
        return 1
    if k <= 0 or k > n:
        return 0
    return k * stirling2(n - 1, k) + stirling2(n - 1, k - 1)


def half_up(n: int) -> int:
    return -(-n // 2)


def decomposition_bound(n: int, option: CoverOption) -> int:
    """Most decompositions of a graph of n nodes."""
    if option.exact and not option.maximal:
        return stirling2(n, half_up(n)) if option.minimum else sum(stirling2(n, k) for k in range(n))
    available = (n + 1 if option.exact else 2 * n + 1) if option.maximal else 2**n - 1
    return comb(available, half_up(n)) if option.minimum else sum(comb(available, k) for k in range(1, n))


def reduction_bound(n: int, option: CoverOption) -> int:
    """Most reductions of a search from n nodes; minimum covers are taken to halve the nodes."""
    if n <= 1:
        return 1
    after = half_up(n - 1) if option.minimum else n - 1
    return decomposition_bound(n, option) * reduction_bound(after, option)


def clique_bounds(n: int) -> tuple[int, int]:
    """Most maximal and partial cliques of n nodes."""
    return 2 * n + 1, 2**n - 1


def count_partial_cliques(graph: VariableGraph, method: str = "exact") -> int:
    """Number of partial cliques with two nodes or more variables' worth of subsets.

    ``exact`` counts distinct subsets; ``overlap`` adds the subsets of each maximal clique and
    subtracts those of each pairwise overlap, which under- or over-counts when three meet.
    """
    cliques = [c.mask for c in maximal_cliques(graph)]
    if method == "exact":
        return len(partial_cliques(graph))
    if method != "overlap":
        raise ValueError(method)
    total = sum(2 ** m.bit_count() - 1 for m in cliques)
    return total - sum(2 ** (a & b).bit_count() for i, a in enumerate(cliques) for b in cliques[i + 1 :] if a & b)


def compare_options(a: CoverOption, b: CoverOption) -> tuple[str, str, str]:
    """How a's choices relate to b's, by clique kind, cover kind and size: <, = or >.

    ``<``: a's choice allows less. Maximal allows less than partial, exact less than simple,
    minimum less than any.
    """

    def sign(x: bool, y: bool) -> str:
        return "=" if x == y else "<" if x else ">"

    return sign(a.maximal, b.maximal), sign(a.exact, b.exact), sign(a.minimum, b.minimum)


def dominates(a: CoverOption, b: CoverOption) -> bool:
    """Whether a's search space is claimed to hold b's: no choice of a allows less."""
    return a != b and "<" not in compare_options(a, b)


def inclusion_lattice() -> list[tuple[str, str]]:
    """Direct inclusions (smaller, larger) between the options' plan spaces."""
    out = []
    for a in OPTIONS.values():
        for b in OPTIONS.values():
            signs = compare_options(a, b)
            if signs.count("<") == 1 and signs.count("=") == 2:
                out.append((a.name, b.name))
    return sorted(out)
