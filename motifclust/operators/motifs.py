"""Small subgraphs: cliques, directed triangles, any other pattern, and mixtures."""

from __future__ import annotations

from dataclasses import dataclass
from functools import lru_cache
from itertools import combinations, permutations, product


@dataclass(frozen=True)
class Motif:
    """A connected pattern on nodes 0..k-1."""

    name: str
    k: int
    arcs: tuple[tuple[int, int], ...]
    directed: bool = False
    induced: bool = False
    triangle_kind: str | None = None

    @staticmethod
    def edge() -> Motif:
        return Motif("edge", 2, ((0, 1),))

    @staticmethod
    def clique(size: int) -> Motif:
        if size < 2:
            raise ValueError("a clique has two nodes or more")
        return Motif.edge() if size == 2 else Motif(f"clique{size}", size, tuple(combinations(range(size), 2)))

    @staticmethod
    def triangle(kind: str, induced: bool = False) -> Motif:
        """``any``, ``cyc`` or ``ffl``."""
        arcs = {"any": ((0, 1), (1, 2), (0, 2)), "cyc": ((0, 1), (1, 2), (2, 0)), "ffl": ((0, 1), (1, 2), (0, 2))}[kind]
        return Motif(kind, 3, arcs, True, induced, kind)

    @staticmethod
    def pattern(arcs: tuple[tuple[int, int], ...], directed: bool = False, induced: bool = False, name: str = "pattern") -> Motif:
        nodes = sorted({n for a in arcs for n in a})
        if nodes != list(range(len(nodes))):
            raise ValueError("nodes of a pattern are 0..k-1")
        seen, todo = {0}, [0]
        while todo:
            here = todo.pop()
            near = {b if a == here else a for a, b in arcs if here in (a, b)} - seen
            seen |= near
            todo += near
        if len(seen) != len(nodes):
            raise ValueError("a pattern is connected")
        return Motif(name, len(nodes), tuple(arcs), directed, induced)

    @property
    def is_clique(self) -> bool:
        return not self.directed and len({frozenset(a) for a in self.arcs}) == self.k * (self.k - 1) // 2

    def automorphisms(self) -> int:
        has = set(self.arcs) | (set() if self.directed else {(b, a) for a, b in self.arcs})
        return sum(all((p[a], p[b]) in has for a, b in has) for p in permutations(range(self.k)))


@dataclass(frozen=True)
class Mixture:
    """The union of the instances of several motifs, each counted ``times``."""

    parts: tuple[tuple[Motif, int], ...]

    @property
    def name(self) -> str:
        return "+".join(m.name for m, _ in self.parts)


@lru_cache(maxsize=8)
def census_table(induced: bool = False, ffl_count: str = "subgraph") -> tuple[tuple[int, int, int, int], ...]:
    """(code, any, cyc, ffl) of all 27 triangle codes.

    A pair x < y has state 1 (x to y), 2 (y to x) or 3 (both); the code of a < b < c is
    ab + 4 bc + 16 ac. General counting chooses one arc of each pair in every way.
    ``ffl_count="printed"`` gives the full triangle 2 feed-forward loops instead of 6.
    """
    out = []
    for ab, bc, ac in product((1, 2, 3), repeat=3):
        cyc = ffl = 0
        for x, y, z in product(*([s] if s < 3 else [1, 2] for s in (ab, bc, ac))):
            around = (x, y, z) in ((1, 1, 2), (2, 2, 1))
            cyc, ffl = cyc + around, ffl + (not around)
        mutual = 3 in (ab, bc, ac)
        if induced and mutual:
            cyc = ffl = 0
        if ffl_count == "printed" and (ab, bc, ac) == (3, 3, 3) and not induced:
            ffl = 2
        out.append((ab + 4 * bc + 16 * ac, 1, cyc, ffl))
    return tuple(out)
