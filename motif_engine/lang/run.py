"""Runs parsed scripts: patterns are remembered, blocks become selections and compositions."""

from __future__ import annotations

from functools import reduce

from ..operators import algebra
from ..operators.select import MatchedCollection, select, select_collection
from ..plans import motifs
from ..plans.predicates import Name, Op, conjuncts, conjunction
from ..sources.model import Catalog, GraphCollection
from .parser import Assign, For, GraphBody, _renamed, parse, patterns


def _matches(block: For, known: dict, grammar: motifs.Grammar, source: GraphCollection, max_depth: int) -> list[MatchedCollection]:
    body = block.pattern if isinstance(block.pattern, GraphBody) else known[block.pattern]
    extra = _renamed(block.where, body.name)
    merged = GraphBody(body.name, body.tag, body.values, body.alternatives, conjunction([c for e in (body.where, extra) for c in conjuncts(e)]))
    find = select if source.single else select_collection
    return [find(source, p, exhaustive=block.exhaustive) for p in patterns(merged, grammar, max_depth)]


def _keys(body: GraphBody, target: str) -> list[tuple[str, str, str]]:
    """(pattern node, accumulated node, attribute) of unify members that equate one attribute with the accumulating graph."""
    out = []
    for m in body.alternatives[0]:
        if m.kind != "unify":
            continue
        w = m.where
        if not (isinstance(w, Op) and w.op == "==" and isinstance(w.left, Name) and isinstance(w.right, Name)):
            raise ValueError("an accumulating block unifies on the equality of one attribute")
        bound, grown = (w.left, w.right) if w.right.parts[0] == target else (w.right, w.left)
        if grown.parts[0] != target or bound.parts[-1] != grown.parts[-1]:
            raise ValueError("an accumulating block compares a bound node's attribute with that of the accumulating graph")
        out.append((bound.parts[-2], grown.parts[-2], bound.parts[-1]))
    return out


def template(body: GraphBody, name: str | None) -> algebra.Template:
    nodes, edges, copies = [], [], []
    local = lambda n: n.split(".", 1)[1] if name and n.startswith(name + ".") else n
    for m in body.alternatives[0]:
        if m.kind == "node":
            if "." in m.names[0]:
                copies.append(local(m.names[0]))
            else:
                nodes.append((m.names[0], m.tag, {k: _renamed(v, name) for k, v in m.values.items()}))
        elif m.kind == "edge":
            edges.append((local(m.names[1]), local(m.names[2]), {k: _renamed(v, name) for k, v in m.values.items()}))
    return algebra.Template(nodes, edges, tuple(copies))


def run(text: str, catalog: Catalog, max_depth: int = 4):
    """The result of the last statement of a script: a collection, a MatchedCollection, or None after definitions only.

    ``let`` puts its graph into the catalog under its name.
    """
    known: dict[str, GraphBody] = {}
    grammar = motifs.Grammar()
    result = None
    for statement in parse(text):
        if isinstance(statement, GraphBody):
            known[statement.name] = statement
            _define(statement, grammar)
        elif isinstance(statement, Assign):
            known[statement.name] = statement.body
        else:
            result = _block(statement, known, grammar, catalog, max_depth)
    return result


def _define(body: GraphBody, grammar: motifs.Grammar) -> None:
    from .parser import _motif_body

    grammar.define(body.name, *[_motif_body(a, {}) for a in body.alternatives])


def _block(block: For, known: dict, grammar: motifs.Grammar, catalog: Catalog, max_depth: int):
    found = _matches(block, known, grammar, catalog.doc(block.source), max_depth)
    body = known.get(block.result) if isinstance(block.result, str) else block.result
    name = block.pattern.name if isinstance(block.pattern, GraphBody) else block.pattern
    if body is None and block.result == name:
        return found[0] if len(found) == 1 else found
    if block.target and any(m.kind == "graph" and m.names[0] == block.target for m in body.alternatives[0]):
        keys = _keys(body, block.target)
        (m,) = found
        grown = algebra.accumulate(m, keys[0][0], keys[1][0], keys[0][2])
        catalog[block.target] = grown
        return grown
    made = [algebra.compose(template(body, name), m) for m in found]
    out = reduce(lambda a, b: algebra.union(a, b, distinct=False), made)
    if block.target:
        catalog[block.target] = out
    return out
