"""Patterns: a simple motif with predicates on its nodes, its edges and the whole."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from . import motifs
from .predicates import Lit, Name, Op, conjunction, split


@dataclass
class Pattern:
    """``node_where`` and ``edge_where`` hold lists of conjuncts; ``graph_where`` those on the graph's own attributes; ``where`` the rest."""

    motif: motifs.Simple
    node_where: dict[str, list] = field(default_factory=dict)
    edge_where: dict[str, list] = field(default_factory=dict)
    graph_where: list = field(default_factory=list)
    where: list = field(default_factory=list)
    name: str = "P"

    @classmethod
    def build(cls, motif: motifs.Simple, where=None, name: str = "P", **labels: str) -> Pattern:
        """From a motif, a predicate tree over its names, and required labels by node."""
        by_node, by_edge, on_graph, rest = split(where, motif.nodes, [e[0] for e in motif.edges])
        for u, label in labels.items():
            by_node.setdefault(u, []).append(Op("==", Name((u, "label")), Lit(label)))
        return cls(motif, by_node, by_edge, on_graph, rest, name)

    @property
    def nodes(self) -> tuple[str, ...]:
        return self.motif.nodes

    @property
    def edges(self) -> tuple[tuple[str, str, str], ...]:
        return self.motif.edges

    def label(self, u: str) -> str | None:
        """The label that node u must have, if its predicate says so."""
        return self._required(u, "label")

    def tag(self, u: str) -> str | None:
        """The tag that node u must have, if its predicate says so."""
        return self._required(u, "tag")

    def _required(self, u: str, name: str) -> str | None:
        for c in self.node_where.get(u, []):
            if isinstance(c, Op) and c.op == "==":
                for a, b in ((c.left, c.right), (c.right, c.left)):
                    if isinstance(a, Name) and a.parts[-1] == name and isinstance(b, Lit):
                        return b.value
        return None

    def part(self, motif: motifs.Simple) -> Pattern:
        """The pattern on some of its nodes, without conjuncts on the whole."""
        own = {e[0] for e in motif.edges}
        return replace(
            self, motif=motif, node_where={u: c for u, c in self.node_where.items() if u in motif.nodes},
            edge_where={e: c for e, c in self.edge_where.items() if e in own}, graph_where=[], where=[],
        )

    def predicate(self):
        return conjunction([c for cs in (*self.node_where.values(), *self.edge_where.values(), self.graph_where, self.where) for c in cs])


@dataclass(frozen=True)
class MatchOptions:
    injective: bool = True
    induced: bool = False
    dedup: str | None = None  # "automorphism": one mapping of each set of mappings that a symmetry of the pattern exchanges


def clique(labels: list[str]) -> Pattern:
    m = motifs.clique(len(labels))
    return Pattern.build(m, **dict(zip(m.nodes, labels)))


def automorphisms(p: Pattern) -> list[tuple[int, ...]]:
    """Permutations of node positions that keep edges and node predicates; for patterns of few nodes."""
    from itertools import permutations

    ends = {frozenset((a, b)) for _, a, b in p.edges}
    own = {u: repr([_bare(c, u) for c in p.node_where.get(u, [])]) for u in p.nodes}
    out = []
    for order in permutations(range(len(p.nodes))):
        to = {u: p.nodes[order[i]] for i, u in enumerate(p.nodes)}
        if all(own[u] == own[to[u]] for u in p.nodes) and {frozenset(to[x] for x in e) for e in ends} == ends:
            out.append(order)
    return out


def _bare(c, u: str):
    if isinstance(c, Name):
        return Name(("_", c.parts[-1]))
    return Op(c.op, _bare(c.left, u), _bare(c.right, u)) if isinstance(c, Op) else c
