"""Predicate trees: built from text or code, split by the names they mention, and turned into Spark columns."""

from __future__ import annotations

from collections.abc import Callable, Iterable
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Lit:
    value: object


@dataclass(frozen=True)
class Name:
    parts: tuple[str, ...]


@dataclass(frozen=True)
class Op:
    op: str
    left: object
    right: object


COMPARE = {"==", "!=", "<", "<=", ">", ">="}
SAME = {"=": "==", "<>": "!=", "and": "&", "or": "|"}


def conjuncts(e) -> list:
    if e is None:
        return []
    return conjuncts(e.left) + conjuncts(e.right) if isinstance(e, Op) and e.op == "&" else [e]


def conjunction(parts: Iterable):
    out = None
    for p in parts:
        out = p if out is None else Op("&", out, p)
    return out


def names_in(e) -> set[Name]:
    if isinstance(e, Name):
        return {e}
    return names_in(e.left) | names_in(e.right) if isinstance(e, Op) else set()


def owner(name: Name, variables: Iterable[str]) -> str | None:
    """The longest variable that starts the dotted name; None if the name belongs to the whole graph."""
    text = ".".join(name.parts)
    found = [v for v in variables if text == v or text.startswith(v + ".")]
    return max(found, key=len) if found else None


def split(e, nodes: Iterable[str], edges: Iterable[str]) -> tuple[dict, dict, list, list]:
    """(by node, by edge, graph-attribute conjuncts, the rest) of a predicate's conjuncts."""
    nodes, edges = list(nodes), list(edges)
    by_node, by_edge, on_graph, rest = {}, {}, [], []
    for c in conjuncts(e):
        owners = {owner(n, nodes + edges) for n in names_in(c)}
        if owners == {None}:
            on_graph.append(c)
        elif len(owners) == 1:
            (v,) = owners
            (by_node if v in nodes else by_edge).setdefault(v, []).append(c)
        else:
            rest.append(c)
    return by_node, by_edge, on_graph, rest


def to_column(e, resolve: Callable[[Name], Column]) -> Column:
    """``resolve`` gives a string, number or, for a name that ends in ``label``, array column. A comparison with a number reads text as a number; what does not read so is null."""
    if isinstance(e, Lit):
        return F.lit(e.value)
    if isinstance(e, Name):
        return resolve(e)
    if e.op in ("&", "|"):
        a, b = to_column(e.left, resolve), to_column(e.right, resolve)
        return a & b if e.op == "&" else a | b
    numeric = lambda x: isinstance(x, Lit) and isinstance(x.value, (int, float)) or isinstance(x, Op)
    labels = [isinstance(x, Name) and x.parts[-1] == "label" for x in (e.left, e.right)]
    a, b = to_column(e.left, resolve), to_column(e.right, resolve)
    if any(labels) and e.op in ("==", "!="):
        same = F.arrays_overlap(a, b) if all(labels) else F.array_contains(a, b) if labels[0] else F.array_contains(b, a)
        return same if e.op == "==" else ~same
    if e.op in "+-*/" or numeric(e.left) or numeric(e.right) or e.op in ("<", "<=", ">", ">="):
        text = any(isinstance(x, Lit) and isinstance(x.value, str) for x in (e.left, e.right))
        if not text:
            a, b = a.try_cast("double"), b.try_cast("double")
    return {
        "==": lambda: a == b, "!=": lambda: a != b, "<": lambda: a < b, "<=": lambda: a <= b, ">": lambda: a > b, ">=": lambda: a >= b,
        "+": lambda: a + b, "-": lambda: a - b, "*": lambda: a * b, "/": lambda: F.try_divide(a, b),
    }[e.op]()
