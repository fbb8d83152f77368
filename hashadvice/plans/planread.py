"""What Spark's plans tell: joins of a query, sizes of their inputs, exchanges and bytes moved.

All private JVM calls of the library are in this module."""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import DataFrame


def _seq(x) -> list:
    return [x.apply(i) for i in range(x.size())]


def _name(node) -> str:
    return node.nodeName()


def _relation(plan, origin: dict) -> None:
    """Attribute id -> (table, column) of a leaf."""
    kind = plan.getClass().getSimpleName()
    if kind == "LogicalRelation":
        table = None
        if plan.catalogTable().isDefined():
            table = plan.catalogTable().get().identifier().table()
        else:
            m = re.search(r"/([^/\s\],]+?)(?:\.parquet)?/?[\],]", str(plan.relation().location().rootPaths().mkString("[", ",", "]")))
            table = m[1] if m else "?"
        for a in _seq(plan.output()):
            origin[a.exprId().id()] = (table, a.name())


@dataclass
class FoundJoin:
    pairs: list[tuple[str, str, str, str]]
    rejected: int
    left_bytes: int
    right_bytes: int
    kind: str


def joins(df: DataFrame) -> list[FoundJoin]:
    """The joins of the optimized plan: equal column pairs traced to base tables, other conditions counted."""
    jvm = df.sparkSession._jvm
    keys_of = getattr(jvm.org.apache.spark.sql.catalyst.planning, "ExtractEquiJoinKeys$")
    keys_of = getattr(keys_of, "MODULE$")
    origin: dict[int, tuple[str, str]] = {}
    found: list[FoundJoin] = []

    def walk(plan) -> None:
        for c in _seq(plan.children()):
            walk(c)
        kind = plan.getClass().getSimpleName()
        if not plan.children().size():
            _relation(plan, origin)
        elif kind == "Project":
            for x in _seq(plan.projectList()):
                if x.getClass().getSimpleName() == "Alias":
                    child = x.child()
                    while child.getClass().getSimpleName() == "Cast":
                        child = child.child()
                    if child.getClass().getSimpleName() == "AttributeReference" and child.exprId().id() in origin:
                        origin[x.exprId().id()] = origin[child.exprId().id()]
        elif kind == "Join":
            size = lambda p: int(str(p.stats().sizeInBytes()))
            got = keys_of.unapply(plan)
            pairs, bad = [], 0
            if got.isDefined():
                t = got.get()
                for left, right in zip(_seq(t._2()), _seq(t._3()), strict=True):
                    ends = []
                    for x in (left, right):
                        while x.getClass().getSimpleName() == "Cast":
                            x = x.child()
                        ends.append(origin.get(x.exprId().id()) if x.getClass().getSimpleName() == "AttributeReference" else None)
                    if None in ends:
                        bad += 1
                    else:
                        pairs.append((*ends[0], *ends[1]))
                bad += int(t._4().isDefined())
            else:
                bad = 1
            found.append(FoundJoin(pairs, bad, size(plan.left()), size(plan.right()), plan.joinType().sql()))

    walk(df._jdf.queryExecution().optimizedPlan())
    return found


def final_plan(df: DataFrame):
    """The physical plan that runs (after the action, the adaptive final one)."""
    plan = df._jdf.queryExecution().executedPlan()
    if plan.getClass().getSimpleName() == "AdaptiveSparkPlanExec":
        plan = plan.finalPhysicalPlan()
    return plan


def nodes(plan) -> list:
    """All physical nodes, looking into query stages once."""
    kind = plan.getClass().getSimpleName()
    if kind == "AdaptiveSparkPlanExec":
        return nodes(plan.finalPhysicalPlan())
    if kind.endswith("QueryStageExec"):
        return nodes(plan.plan())
    return [plan, *(x for c in _seq(plan.children()) for x in nodes(c))]


def metric(node, name: str) -> int:
    m = node.metrics().get(name)
    return int(m.get().value()) if m.isDefined() else 0


def measured(df: DataFrame) -> dict[str, int]:
    """Run the query and read what it moved: exchanges, broadcasts, their bytes, bytes scanned."""
    rows = df._jdf.queryExecution()
    rows.toRdd().count()
    out = {"exchanges": 0, "broadcasts": 0, "shuffle_data": 0, "broadcast_data": 0, "shuffle_written": 0, "scanned": 0}
    for n in nodes(rows.executedPlan()):
        kind = n.getClass().getSimpleName()
        if kind == "ShuffleExchangeExec":
            out["exchanges"] += 1
            out["shuffle_data"] += metric(n, "dataSize")
            out["shuffle_written"] += metric(n, "shuffleBytesWritten")
        elif kind == "BroadcastExchangeExec":
            out["broadcasts"] += 1
            out["broadcast_data"] += metric(n, "dataSize")
        elif kind == "FileSourceScanExec":
            out["scanned"] += metric(n, "filesSize")
    return out


def exchanges(df: DataFrame) -> int:
    """Hash exchanges of the plan as it is now; none below a join proves it collocated."""
    return sum(n.getClass().getSimpleName() == "ShuffleExchangeExec" and "hashpartitioning" in n.outputPartitioning().toString() for n in nodes(df._jdf.queryExecution().executedPlan()))
