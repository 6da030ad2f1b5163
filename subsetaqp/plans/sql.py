"""SQL text to the builder: SUM, COUNT, AVG or an AVG of a CASE over one table with a conjunction of equalities.

The session's own parser reads the text; its unresolved tree is walked, anything else is refused.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..operators.layout import Segmented
from .api import approx


def _seq(x) -> list:
    return [x.apply(i) for i in range(x.size())]


def _literal(node):
    if node.getClass().getSimpleName() != "Literal":
        raise ValueError(f"a literal is needed, not {node.toString()}")
    v = node.value()
    return v.toString() if hasattr(v, "getBytes") or not isinstance(v, (int, float, bool)) else v


def _conjuncts(node) -> list:
    kind = node.getClass().getSimpleName()
    if kind == "And":
        return _conjuncts(node.left()) + _conjuncts(node.right())
    if kind != "EqualTo":
        raise ValueError(f"only equalities joined by AND can be answered, not {node.toString()}")
    return [(".".join(_seq(node.left().nameParts())), _literal(node.right()))]


def approx_sql(spark: SparkSession, text: str, tables: dict[str, tuple[DataFrame | Segmented, DataFrame, DataFrame]], ratio: float | None = None, error: float | None = None, confidence: float = 0.99, dependent: tuple[str, ...] = (), seed: str = "0") -> DataFrame:
    """``tables`` maps a name in the text to (rows, occurrence map, segments)."""
    plan = spark._jsparkSession.sessionState().sqlParser().parsePlan(text)
    if plan.getClass().getSimpleName() not in ("Aggregate", "Project"):
        raise ValueError("one SELECT of an aggregate is needed")
    grouping = [g.toString().strip("'`") for g in _seq(plan.groupingExpressions())] if plan.getClass().getSimpleName() == "Aggregate" else []
    outputs = _seq(plan.aggregateExpressions() if plan.getClass().getSimpleName() == "Aggregate" else plan.projectList())
    child = plan.child()
    where: list = []
    if child.getClass().getSimpleName() == "Filter":
        where, child = _conjuncts(child.condition()), child.child()
    if child.getClass().getSimpleName() == "SubqueryAlias":
        child = child.child()
    if child.getClass().getSimpleName() != "UnresolvedRelation":
        raise ValueError("one table is needed in FROM")
    name = ".".join(_seq(child.multipartIdentifier()))
    job = approx(*tables[name]).where(**dict(where)).seed(seed).dependent(*dependent)
    aggregate = None
    for node in outputs:
        while node.getClass().getSimpleName() in ("Alias", "UnresolvedAlias"):
            node = node.child()
        if node.getClass().getSimpleName() != "UnresolvedFunction":
            if node.toString().strip("'`") in grouping:
                continue
            raise ValueError(f"cannot answer {node.toString()}")
        if aggregate:
            raise ValueError("one aggregate at a time")
        aggregate = node
    if aggregate is None:
        raise ValueError("an aggregate is needed")
    kind = ".".join(_seq(aggregate.nameParts())).lower()
    argument = _seq(aggregate.arguments())[0]
    if kind == "count":
        job = job.count()
    elif kind in ("sum", "avg", "mean"):
        measure = argument.sql()
        job = job.sum(measure) if kind == "sum" else job.avg(measure)
    else:
        raise ValueError(f"{kind} has no closed form; use the bootstrap")
    job = job.group_by(*grouping) if grouping else job
    return (job.error(error, confidence) if error else job.ratio(ratio or 0.1)).run()
