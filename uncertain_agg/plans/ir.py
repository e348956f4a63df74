"""A small query representation: one plan, run plainly (no expressions) or annotated, for the cost comparison.

Rewrites here are those that Catalyst cannot know: filters on constants sink below the annotation, so that tokens are built
late; projections merge; a union of projections merges once; certain inputs make the whole plan plain.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.frame import AnnotatedFrame


@dataclass(frozen=True)
class Scan:
    df: DataFrame
    p: str | None = "p"  # None: certain
    tid: str = "tid"


@dataclass(frozen=True)
class Filter:
    child: object
    condition: str


@dataclass(frozen=True)
class Project:
    child: object
    columns: tuple[str, ...]
    merge: bool = True


@dataclass(frozen=True)
class Join:
    left: object
    right: object
    on: tuple[str, ...]


@dataclass(frozen=True)
class Union:
    left: object
    right: object


@dataclass(frozen=True)
class Aggregate:
    child: object
    keys: tuple[str, ...]
    aggregates: tuple[tuple[str, str, str | None], ...]  # name, monoid, column


@dataclass(frozen=True)
class AggFilter:
    child: object
    column: str
    theta: str
    value: int


def rewrite(q):
    """To a fixed point: sink filters, merge projections."""
    if isinstance(q, Filter):
        child = rewrite(q.child)
        if isinstance(child, Project) and not isinstance(child.child, Aggregate):
            return rewrite(Project(Filter(child.child, q.condition), child.columns, child.merge))
        if isinstance(child, Union):
            return rewrite(Union(Filter(child.left, q.condition), Filter(child.right, q.condition)))
        if isinstance(child, Filter):
            return rewrite(Filter(child.child, f"({child.condition}) AND ({q.condition})"))
        return Filter(child, q.condition)
    if isinstance(q, Project):
        child = rewrite(q.child)
        if isinstance(child, Project) and set(q.columns) <= set(child.columns):
            return rewrite(Project(child.child, q.columns, q.merge or child.merge)) if q.merge else Project(child, q.columns, q.merge)
        return Project(child, q.columns, q.merge)
    if isinstance(q, Join | Union):
        return replace(q, left=rewrite(q.left), right=rewrite(q.right))
    if isinstance(q, Aggregate | AggFilter):
        return replace(q, child=rewrite(q.child))
    return q


def certain(q) -> bool:
    if isinstance(q, Scan):
        return q.p is None
    if isinstance(q, Join | Union):
        return certain(q.left) and certain(q.right)
    return certain(q.child)


def annotated(q) -> AnnotatedFrame:
    """Step 1 of the plan."""
    if isinstance(q, Scan):
        if q.p is None:
            return AnnotatedFrame.certain(q.df)
        frame = AnnotatedFrame.independent(q.df, q.p, q.tid)
        return frame._with(frame.df.drop(q.p, q.tid), simple=True)
    if isinstance(q, Filter):
        return annotated(q.child).where(q.condition)
    if isinstance(q, Project):
        child = annotated(q.child)
        return child.project(list(q.columns)) if q.merge else child.select(*q.columns)
    if isinstance(q, Join):
        return annotated(q.left).join(annotated(q.right), list(q.on))
    if isinstance(q, Union):
        return annotated(q.left).union(annotated(q.right))
    if isinstance(q, Aggregate):
        named = {n: (m, c) for n, m, c in q.aggregates}
        return annotated(q.child).group_by(*q.keys).agg(**named) if q.keys else annotated(q.child).agg(**named)
    return annotated(q.child).where_agg(q.column, q.theta, q.value)


_PLAIN = {"SUM": F.sum, "MIN": F.min, "MAX": F.max, "PROD": F.product}


def plain(q) -> DataFrame:
    """The same plan without expressions: all tuples there.  Bag semantics; a merging projection keeps multiplicities."""
    if isinstance(q, Scan):
        return q.df.drop(*(x for x in (q.p, q.tid) if x and x in q.df.columns))
    if isinstance(q, Filter):
        return plain(q.child).where(q.condition)
    if isinstance(q, Project):
        return plain(q.child).select(*q.columns)
    if isinstance(q, Join):
        return plain(q.left).join(plain(q.right), list(q.on))
    if isinstance(q, Union):
        return plain(q.left).unionByName(plain(q.right))
    if isinstance(q, Aggregate):
        out = [F.count("*").cast("long").alias(n) if m == "COUNT" else _PLAIN[m](F.col(c).cast("long")).cast("long").alias(n) for n, m, c in q.aggregates]
        return plain(q.child).groupBy(*q.keys).agg(*out)
    op = {"=": "=", "<>": "<>"}.get(q.theta, q.theta)
    return plain(q.child).where(f"{q.column} {op} {q.value}")
