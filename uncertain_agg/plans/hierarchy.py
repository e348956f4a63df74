"""Which queries are tractable: the hierarchical test, with nested aggregates stripped.

A query is a set of atoms (uncertain tables with their variables), head variables, and nested aggregate sub-queries.  It
is hierarchical if of any two variables outside the head the sets of atoms that have them nest or are disjoint, and no
uncertain table occurs twice.  A query with aggregates is tractable if every sub-query is, and so is the whole once each
aggregate is replaced by its sub-query without aggregation.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from itertools import combinations


@dataclass(frozen=True)
class Atom:
    table: str
    variables: frozenset[str]
    uncertain: bool = True

    @staticmethod
    def of(table: str, variables: str, uncertain: bool = True) -> Atom:
        return Atom(table, frozenset(variables.split()), uncertain)


@dataclass(frozen=True)
class Query:
    atoms: tuple[Atom, ...]
    head: frozenset[str] = frozenset()
    aggregates: tuple[Query, ...] = field(default=())  # nested, compared with a constant, an attribute or each other


@dataclass(frozen=True)
class Verdict:
    tractable: bool
    reason: str
    root: str | None = None


def is_hierarchical(query: Query) -> Verdict:
    tables = [a.table for a in query.atoms if a.uncertain]
    if len(set(tables)) < len(tables):
        return Verdict(False, "an uncertain table occurs twice")
    where = {x: frozenset(i for i, a in enumerate(query.atoms) if x in a.variables) for x in set().union(*(a.variables for a in query.atoms)) - query.head} if query.atoms else {}
    for x, y in combinations(sorted(where), 2):
        a, b = where[x], where[y]
        if a & b and not a <= b and not b <= a:
            return Verdict(False, f"{x} and {y} cross")
    root = next((x for x in sorted(where) if len(where[x]) == len(query.atoms)), None)
    return Verdict(True, "hierarchical", root)


def strip(query: Query) -> list[Query]:
    """The query's sub-queries without aggregation, innermost first, itself last."""
    inner = [q for sub in query.aggregates for q in strip(sub)]
    atoms = (*query.atoms, *(a for sub in query.aggregates for a in strip(sub)[-1].atoms))
    return [*inner, Query(atoms, query.head)]


def tractability(query: Query) -> Verdict:
    for q in strip(query):
        if not (v := is_hierarchical(q)).tractable:
            return Verdict(False, v.reason)
    return is_hierarchical(strip(query)[-1])
