"""SQL text to operations, through Spark's own parser."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from .operations import Delete, InsertRows, Operation, OperationError, Update


def _children(seq) -> list:
    out, it = [], seq.iterator()
    while it.hasNext():
        out.append(it.next())
    return out


def _relation(plan) -> str:
    """The name of an unresolved relation, through aliases."""
    while plan.getClass().getSimpleName() == "SubqueryAlias":
        plan = plan.child()
    return _children(plan.multipartIdentifier())[-1]


def parse_statement(spark: SparkSession, sql: str) -> Operation:
    """DELETE, UPDATE and INSERT statements on relations of the monitor.

    The parsed plan gives the relation and the parts; conditions and assignments keep Spark's own text of them. A
    MERGE has two effects and is refused: submit its update and its insert.
    """
    plan = spark._jsparkSession.sessionState().sqlParser().parsePlan(sql)
    kind = plan.getClass().getSimpleName()
    if kind == "DeleteFromTable":
        return Delete(_relation(plan.table()), plan.condition().sql())
    if kind == "UpdateTable":
        changes = {}
        for a in _children(plan.assignments()):
            changes[a.key().sql().strip("`").split(".")[-1]] = F.expr(a.value().sql())
        where = plan.condition()
        return Update(_relation(plan.table()), changes, where.get().sql() if where.isDefined() else True)
    if kind == "InsertIntoStatement":
        rel, at = _relation(plan.table()), sql.upper().index("INTO")
        body = sql[at + 4 :].strip()
        name = body.split(None, 1)
        query = name[1] if len(name) > 1 else ""
        query = query.removeprefix("TABLE ").strip()
        df = spark.sql(query if query.upper().startswith(("SELECT", "VALUES", "WITH")) else f"VALUES {query.split('VALUES', 1)[-1]}")
        columns = _children(plan.userSpecifiedCols())
        return InsertRows(rel, df.toDF(*columns)) if columns else InsertRows(rel, df, positional=True)
    raise OperationError(f"{kind} is not an operation of the monitor")


def run_script(session, statements: list[str]):
    for s in statements:
        session.submit(parse_statement(session.spark, s))
    return session
