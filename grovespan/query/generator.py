"""Random queries from a guide (parent tag -> child tags), in sets by their number of ORs."""

from __future__ import annotations

import random
from dataclasses import dataclass, field

from .tree import CHILD, AllOf, AnyOf, Node, Pred, Step, Twig


@dataclass(frozen=True)
class Guide:
    """The tags under each tag, and for value leaves the values they take, about equally often, in order."""

    root: str
    children: dict[str, tuple[str, ...]]
    values: dict[str, tuple] = field(default_factory=dict)

    def test(self, tag: str, share: float) -> Pred | None:
        """The test that lets about `share` of a leaf's elements through: the nearest number of its values, one at least."""
        held = self.values.get(tag)
        if not held:
            return None
        n = max(1, round(len(held) * share))
        if isinstance(held[0], str):
            return Pred("=", held[0]) if n == 1 else Pred("in", held[:n])
        return Pred("<=", held[n - 1])


#: Shares of elements that the test of a value leaf lets through.
SAME = (0.001, 0.005, 0.01, 0.05)
VARIED = (0.001, 0.01, 0.05, 0.1)


def wirings(nodes: list[Node]) -> list[list[Node]]:
    """All ways to connect two or three picked children: directly, by OR, or by AND inside OR."""
    if len(nodes) == 1:
        return [nodes]
    if len(nodes) == 2:
        return [nodes, [AnyOf(tuple(nodes))]]
    a, b, c = nodes
    pairs = [((a, b), c), ((a, c), b), ((b, c), a)]
    return [nodes, [AnyOf((a, b, c))], *[[AnyOf(p), r] for p, r in pairs], *[[AnyOf((AllOf(p), r))] for p, r in pairs]]


def random_twig(guide: Guide, seed: int, n_or: int, selectivity: float | str = 0.01) -> Twig:
    """A random walk from the root to value leaves with exactly n_or ORs.

    At each tag one to three children are picked and wired at random, and each leaf that is
    reached gets a test.  Selectivity is one share for all tests, or "vary": one drawn for each.
    """
    rng = random.Random(f"{seed}/{n_or}/{selectivity}")

    def grow(tag: str, axis: str) -> Step:
        kids = guide.children.get(tag, ())
        if not kids:
            return Step(tag, CHILD, guide.test(tag, rng.choice(VARIED) if selectivity == "vary" else float(selectivity)))
        picked = rng.sample(kids, min(rng.choice((1, 1, 2, 3)), len(kids)))
        return Step(tag, axis, None, tuple(rng.choice(wirings([grow(k, CHILD) for k in picked]))))

    for _ in range(100_000):
        q = Twig(grow(guide.root, "//")).simplify()
        if q.n_or() == n_or:
            q.last_name = q.output_steps()[-1].name
            return q
    raise ValueError("the guide allows no such query")


def query_set(guide: Guide, n_or: int, size: int, seed: int = 0, selectivity: float | str = 0.01) -> list[Twig]:
    return [random_twig(guide, seed * 1000 + k, n_or, selectivity) for k in range(size)]


def or_chain(k: int, bound: int = 10) -> Twig:
    """A query with k ORs in a row under one step, whose decomposition has 2^k parts."""
    flags = [("qty", 5), ("disc", 0.01), ("size", 5), ("v", bound), ("qty", 10)]
    blocks = [AnyOf((Step("v", "//", Pred("<=", bound + i)), Step(t, "//", Pred("<=", b)))) for i, (t, b) in enumerate(flags[:k])]
    q = Twig(Step("order", "//", None, (Step("line", CHILD, None, tuple(blocks)),)))
    q.last_name = "line"
    return q
