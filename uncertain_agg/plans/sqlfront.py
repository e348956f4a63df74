"""SQL for uncertain tables: Spark's own parser reads the text, and its logical plan becomes a plan of ours.

Registered tables are names of AnnotatedFrames.  The subset is SELECT of columns and of SUM, MIN, MAX, COUNT, over one
table or inner joins USING common columns, with WHERE on constants and GROUP BY.
"""

from __future__ import annotations

import re

from pyspark.sql import SparkSession

from ..operators.frame import AnnotatedFrame

_TABLES: dict[str, AnnotatedFrame] = {}


def register(name: str, frame: AnnotatedFrame) -> None:
    _TABLES[name.lower()] = frame


def uncertain_sql(spark: SparkSession, text: str) -> AnnotatedFrame:
    plan = spark._jsparkSession.sessionState().sqlParser().parsePlan(text)
    return _lower(plan)


def _kids(plan) -> list:
    return [plan.children().apply(i) for i in range(plan.children().size())]


def _lower(plan) -> AnnotatedFrame:
    kind = plan.getClass().getSimpleName()
    if kind == "UnresolvedRelation":
        return _TABLES[plan.tableName().replace("`", "").lower()]
    kids = _kids(plan)
    if kind == "SubqueryAlias":
        return _lower(kids[0])
    if kind == "Filter":
        return _lower(kids[0]).where(plan.condition().sql())
    if kind == "Join":
        using = re.findall(r"[\w]+", plan.joinType().toString().partition("(")[2].partition(",List(")[2] or plan.joinType().usingColumns().mkString(","))
        return _lower(kids[0]).join(_lower(kids[1]), using)
    if kind in ("Aggregate", "Project"):
        exprs = plan.aggregateExpressions() if kind == "Aggregate" else plan.projectList()
        texts = [exprs.apply(i).sql() for i in range(exprs.size())]
        columns, aggregates = [], {}
        for t in texts:
            t = t.replace("`", "")
            if m := re.fullmatch(r"(?i)(sum|min|max|count)\((.*)\)(?: AS (\w+))?", t):
                name = m[3] or re.sub(r"\W+", "_", f"{m[1]}_{m[2]}").strip("_")
                aggregates[name] = (m[1].upper(), None if m[1].lower() == "count" else m[2])
            else:
                columns.append(t)
        child = _lower(kids[0])
        if kind == "Project" and not aggregates:
            return child.project(columns)
        return child.group_by(*columns).agg(**aggregates) if columns else child.agg(**aggregates)
    raise NotImplementedError(f"{kind} is outside the SQL subset")
