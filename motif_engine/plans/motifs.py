"""Motifs: graph structures built from smaller ones. Everything here is a small tree on the driver.

A body is a tuple of members. A grammar names alternative bodies; deriving a name gives the finite list of simple
motifs up to a depth, with nested names such as ``X.v1``. Nodes are merged by union-find; edges whose ends merge become one.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from itertools import product


@dataclass(frozen=True)
class Node:
    name: str


@dataclass(frozen=True)
class Edge:
    name: str
    src: str
    dst: str


@dataclass(frozen=True)
class Part:
    """A nested motif, by name in the grammar or given in place, under an alias."""

    motif: str | tuple
    alias: str


@dataclass(frozen=True)
class Unify:
    names: tuple[str, ...]


@dataclass(frozen=True)
class Export:
    inner: str
    outer: str


@dataclass(frozen=True)
class Either:
    bodies: tuple[tuple, ...]


@dataclass(frozen=True)
class Simple:
    """A motif of constant structure."""

    nodes: tuple[str, ...]
    edges: tuple[tuple[str, str, str], ...]

    def neighbours(self, u: str) -> list[str]:
        return list(dict.fromkeys([b if a == u else a for _, a, b in self.edges if u in (a, b) and a != b]))

    def ball(self, u: str, radius: int) -> Simple:
        """The nodes within ``radius`` hops of u and all edges among them."""
        inside = [u]
        for _ in range(radius):
            inside += [w for x in list(inside) for w in self.neighbours(x) if w not in inside]
            inside = list(dict.fromkeys(inside))
        return Simple(tuple(inside), tuple(e for e in self.edges if e[1] in inside and e[2] in inside))

    def key(self) -> tuple:
        return tuple(sorted(self.nodes)), tuple(sorted(tuple(sorted(e[1:])) for e in self.edges))


class InterfaceError(ValueError):
    """Alternatives or recursion steps that do not show the same names to the outside."""


def _assemble(nodes, edges, classes) -> Simple:
    parent = {n: n for n in nodes}

    def root(n):
        if n not in parent:
            raise InterfaceError(f"no node {n!r}")
        while parent[n] != n:
            parent[n] = parent[parent[n]]
            n = parent[n]
        return n

    rank = lambda n: (n.count("."), nodes.index(n))  # noqa: E731  outer names win
    for names in classes:
        for other in names[1:]:
            a, b = root(names[0]), root(other)
            if a != b:
                parent[max(a, b, key=rank)] = min(a, b, key=rank)
    kept, seen = [], set()
    for name, a, b in edges:
        ends = (root(a), root(b))
        if ends not in seen and ends[::-1] not in seen:
            seen.add(ends)
            kept.append((name, *ends))
    return Simple(tuple(n for n in nodes if root(n) == n), tuple(kept))


@dataclass
class Grammar:
    bodies: dict[str, list[tuple]] = field(default_factory=dict)

    def define(self, name: str, *alternatives: tuple) -> Grammar:
        self.bodies[name] = list(alternatives)
        return self

    def _expand(self, body: tuple, depth: int):
        """(nodes, edges, classes, aliases) of each derivation."""
        options: list[list[tuple]] = []
        for m in body:
            if isinstance(m, Node):
                options.append([([m.name], [], [])])
            elif isinstance(m, Edge):
                options.append([([], [(m.name, m.src, m.dst)], [])])
            elif isinstance(m, Unify):
                options.append([([], [], [m.names])])
            elif isinstance(m, Export):
                options.append([([m.outer], [], [(m.outer, m.inner)])])
            elif isinstance(m, Either):
                options.append([x for b in m.bodies for x in self._expand(b, depth)])
            else:
                inner = self._simple(m.motif, depth - 1) if isinstance(m.motif, str) else [_assemble(*x) for x in self._expand(m.motif, depth)]
                add = lambda n, a=m.alias: f"{a}.{n}"
                options.append([([add(n) for n in s.nodes], [(f"{m.alias}.{e}", add(a), add(b)) for e, a, b in s.edges], []) for s in inner])
        for chosen in product(*options):
            yield [n for c in chosen for n in c[0]], [e for c in chosen for e in c[1]], [u for c in chosen for u in c[2]]

    def _simple(self, name: str, depth: int) -> list[Simple]:
        if depth < 0:
            return []
        return [_assemble(*x) for body in self.bodies[name] for x in self._expand(body, depth)]

    def derive(self, name: str, max_depth: int = 4, max_nodes: int = 64) -> list[Simple]:
        """Different simple motifs of at most ``max_nodes`` nodes derivable within ``max_depth`` nested uses."""
        found = {s.key(): s for s in reversed(self._simple(name, max_depth)) if len(s.nodes) <= max_nodes}
        return sorted(found.values(), key=lambda s: (len(s.nodes), len(s.edges), s.key()))

    def is_recursive(self, name: str | None = None) -> bool:
        """Whether some name, or ``name``, uses itself; a grammar that does not is plain relational algebra."""

        def used(body):
            for m in body:
                if isinstance(m, Part):
                    yield from [m.motif] if isinstance(m.motif, str) else used(m.motif)
                elif isinstance(m, Either):
                    for b in m.bodies:
                        yield from used(b)

        def reaches(start):
            todo, seen = [start], set()
            while todo:
                for body in self.bodies.get(todo.pop(), []):
                    for n in used(body):
                        if n == start:
                            return True
                        if n not in seen:
                            seen.add(n)
                            todo.append(n)
            return False

        return any(map(reaches, [name] if name else self.bodies))


def simple(nodes: str | list[str], edges: list[tuple[str, str]] = ()) -> Simple:
    names = nodes.split() if isinstance(nodes, str) else list(nodes)
    return Simple(tuple(names), tuple((f"e{i + 1}", a, b) for i, (a, b) in enumerate(edges)))


def _body(s: Simple) -> tuple:
    return (*map(Node, s.nodes), *(Edge(*e) for e in s.edges))


def beside(**parts: Simple) -> Simple:
    """Constituents side by side, unconnected."""
    return link(parts, [])


def link(parts: dict[str, Simple], edges: list[tuple[str, str]]) -> Simple:
    """Constituents connected by new edges."""
    body = (*(Part(_body(s), a) for a, s in parts.items()), *(Edge(f"link{i}", *e) for i, e in enumerate(edges)))
    return _assemble(*next(iter(Grammar()._expand(body, 0))))


def unify(parts: dict[str, Simple], classes: list[tuple[str, ...]]) -> Simple:
    """Constituents that share nodes."""
    body = (*(Part(_body(s), a) for a, s in parts.items()), *map(Unify, map(tuple, classes)))
    return _assemble(*next(iter(Grammar()._expand(body, 0))))


def either(base: tuple, *bodies: tuple) -> list[Simple]:
    """A base with one of several bodies; all must attach through the same names of the base."""
    own = {m.name for m in base if isinstance(m, Node)}
    faces = [frozenset(n for m in b if isinstance(m, Edge) for n in (m.src, m.dst) if n in own) for b in bodies]
    if len(set(faces)) > 1:
        raise InterfaceError(f"alternatives attach to {[sorted(f) for f in faces]}")
    return [_assemble(*x) for x in Grammar()._expand((*base, Either(tuple(bodies))), 0)]


PATHS = Grammar().define(
    "Path",
    (Node("v1"), Node("v2"), Edge("e1", "v1", "v2")),
    (Part("Path", "Path"), Node("v1"), Edge("e1", "v1", "Path.v1"), Export("Path.v2", "v2")),
).define("Cycle", (Part("Path", "Path"), Edge("close", "Path.v1", "Path.v2")))


def path(n_edges: int) -> Simple:
    return next(s for s in PATHS.derive("Path", n_edges) if len(s.edges) == n_edges)


def cycle(n: int) -> Simple:
    """A cycle of ``n`` >= 3 nodes: a path and an edge between its ends."""
    return next(s for s in PATHS.derive("Cycle", n) if len(s.nodes) == n and len(s.edges) == n)


def clique(n: int) -> Simple:
    names = [f"u{i + 1}" for i in range(n)]
    return simple(names, [(a, b) for i, a in enumerate(names) for b in names[i + 1 :]])


def star_of(unit: Simple, attach: str, times: int) -> Simple:
    """A root joined to ``attach`` in each of ``times`` copies of ``unit``."""
    body = (Node("v0"), *(Part(_body(unit), f"c{i + 1}") for i in range(times)), *(Edge(f"root{i}", "v0", f"c{i + 1}.{attach}") for i in range(times)))
    return _assemble(*next(iter(Grammar()._expand(body, 0))))
