"""Safe plans: the probability that a hierarchical join has an answer, as nested independent joins and projections.

Atoms are DataFrames of independent tuples whose columns are their variables, plus p.  Atoms that share no variable
outside the head are joined; a variable of all atoms is kept in the head of the inner plan and projected away after it,
which is independent since different values of it use different tuples.  Everything is a DataFrame operation.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame

from ..operators.closed_form import independent_join, independent_project
from .hierarchy import Atom, Query, is_hierarchical


class NotHierarchical(ValueError):
    pass


def safe_plan(atoms: dict[str, DataFrame], head: list[str]) -> DataFrame:
    """head columns and p, the probability that some combination of tuples joins for them."""
    shapes = {n: frozenset(c for c in df.columns if c != "p") for n, df in atoms.items()}
    verdict = is_hierarchical(Query(tuple(Atom(n, v) for n, v in shapes.items()), frozenset(head)))
    if not verdict.tractable:
        raise NotHierarchical(verdict.reason)
    return _plan(atoms, shapes, frozenset(head))


def _plan(atoms: dict[str, DataFrame], shapes: dict[str, frozenset[str]], head: frozenset[str]) -> DataFrame:
    names = list(atoms)
    if len(names) == 1:
        name = names[0]
        keep = sorted(shapes[name] & head)
        if shapes[name] <= head:
            return atoms[name]
        return independent_project(atoms[name], keep).withColumnRenamed("prob", "p")
    groups = _linked(names, shapes, head)
    if len(groups) > 1:
        parts = [(_plan({n: atoms[n] for n in g}, shapes, head), frozenset().union(*(shapes[n] for n in g)) & head) for g in groups]

        def meet(a, b):
            return independent_join(a[0], b[0], sorted(a[1] & b[1])) if a[1] & b[1] else independent_join(a[0], b[0], []), a[1] | b[1]

        return reduce(meet, parts)[0]
    root = min(x for x in frozenset().union(*shapes.values()) - head if all(x in shapes[n] for n in names))
    keep = frozenset().union(*(shapes[n] for n in names)) & head
    inner = _plan(atoms, shapes, head | {root})
    return independent_project(inner, sorted(keep)).withColumnRenamed("prob", "p")


def _linked(names: list[str], shapes: dict[str, frozenset[str]], head: frozenset[str]) -> list[list[str]]:
    groups: list[tuple[list[str], frozenset[str]]] = []
    for n in names:
        own, mine = [n], shapes[n] - head
        rest = []
        for members, variables in groups:
            if variables & mine:
                own, mine = members + own, mine | variables
            else:
                rest.append((members, variables))
        groups = [*rest, (own, mine)]
    return [g for g, _ in groups]
