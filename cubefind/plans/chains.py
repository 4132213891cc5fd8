"""Chains of steps: one aggregate, then steps along dimensions; which are compatible, and where they are valid."""

from __future__ import annotations

from dataclasses import dataclass

from cubefind.model import Dim, Measure
from cubefind.operators.cube import bit
from cubefind.operators.steps import DEFAULT_STEPS, STEPS


@dataclass(frozen=True)
class Chain:
    agg: str
    steps: tuple[tuple[str, int], ...] = ()  # (step, dimension)

    @property
    def depth(self) -> int:
        return 1 + len(self.steps)

    @property
    def dims(self) -> frozenset[int]:
        return frozenset(x for _, x in self.steps)

    def name(self, dims: list[Dim]) -> str:
        return ">".join([self.agg, *(f"{s}@{dims[x].name}" for s, x in self.steps)])


def kind_of_measure(m: Measure) -> str:
    return "additive" if m.agg in ("sum", "count") else "plain"


def compatible(kind: str, dim_before: int | None, step: str, dim: int) -> bool:
    """Whether a step may follow values of a kind that came from a step along dim_before (None: the aggregate).

    rank yields positions, of which only changes make sense; shares and deviations add up to 1 and 0 along their own
    dimension, so taking shares of non-additive values or repeating either along the same dimension says nothing."""
    s = STEPS[step]
    if kind == "rank":
        return s.ordinal
    if s.accepts is not None and kind not in s.accepts:
        return False
    if kind == "share" and step == "share" or kind == "dev" and step == "dev":
        return dim != dim_before
    return True


def enumerate_chains(dims: list[Dim], measure: Measure, tau: int, rules: str = "typed", steps: tuple[str, ...] = DEFAULT_STEPS) -> list[Chain]:
    """All chains of depth tau. rules 'typed': compatible neighbours only; 'all': every pair (ordinality still holds)."""
    if tau < 1:
        raise ValueError("depth is at least 1")
    out = [(Chain(measure.agg), kind_of_measure(measure))]
    for _ in range(tau - 1):
        longer = []
        for chain, kind in out:
            last = chain.steps[-1][1] if chain.steps else None
            for name in steps:
                for x, d in enumerate(dims):
                    if STEPS[name].ordinal and not d.ordinal:
                        continue
                    if rules == "all" or compatible(kind, last, name, x):
                        longer.append((Chain(chain.agg, (*chain.steps, (name, x))), STEPS[name].yields))
        out = longer
    return [c for c, _ in out]


def is_valid(gid: int, axis: int, chain: Chain, d: int) -> bool:
    """gid: the parent cell's fixed dimensions. Every step's dimension is fixed there or is the axis."""
    have = gid | bit(d, axis)
    return all(have & bit(d, x) for x in chain.dims)


def shares_within(chain: Chain, axis: int) -> bool:
    """Whether all members of a peer set along the axis use the same values one level down."""
    return bool(chain.steps) and chain.steps[-1][1] == axis


def chain_trie(chains: list[Chain]) -> dict[tuple, list[tuple[str, int]]]:
    """Prefix -> the steps that follow it in some chain: each prefix is computed once."""
    trie: dict[tuple, list[tuple[str, int]]] = {}
    for c in chains:
        for k, step in enumerate(c.steps):
            after = trie.setdefault(c.steps[:k], [])
            if step not in after:
                after.append(step)
    return trie


def search_space(types: int, d: int, step_kinds: int, tau: int, largest: int) -> int:
    """Upper bound on (peer set, chain, type) triples: types * d * (step kinds * d)^(tau - 1) * (largest domain + 1)^d."""
    return types * d * (step_kinds * d) ** (tau - 1) * (largest + 1) ** d


def enumeration_calls(fixed: int) -> int:
    """How often a recursion that fixes dimensions in any order visits a cell with so many fixed ones."""
    out = 1
    for i in range(2, fixed + 1):
        out *= i
    return out
