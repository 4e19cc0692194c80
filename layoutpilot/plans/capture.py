"""Telemetry from executed plans: predicates, projections and file counters, read from the optimised plan.

Internal plan JSON may change: nodes that are not known become opaque atoms. Needs a classic session; with others, register
predicates by hand.
"""

from __future__ import annotations

import json
from dataclasses import dataclass, field

from pyspark.sql import DataFrame

from layoutpilot.plans.predicates import And, Atom, NormalForm, Not, Or, normalise

_COMPARE = {"EqualTo": ("lo", "hi", True), "GreaterThan": ("lo", None, False), "GreaterThanOrEqual": ("lo", None, True), "LessThan": (None, "hi", False), "LessThanOrEqual": (None, "hi", True)}
_FLIP = {"GreaterThan": "LessThan", "LessThan": "GreaterThan", "GreaterThanOrEqual": "LessThanOrEqual", "LessThanOrEqual": "GreaterThanOrEqual", "EqualTo": "EqualTo"}


@dataclass
class CapturedScan:
    columns: list[str]
    form: NormalForm = field(default_factory=NormalForm)


def _tree(nodes: list[dict], at: int = 0) -> tuple[tuple, int]:
    """Pre-order list to (node, children)."""
    node, kids, nxt = nodes[at], [], at + 1
    for _ in range(node.get("num-children", 0)):
        kid, nxt = _tree(nodes, nxt)
        kids.append(kid)
    return (node, kids), nxt


def _kind(node: dict) -> str:
    return node["class"].rsplit(".", 1)[-1]


def _path(t: tuple) -> str | None:
    """A column path through struct fields and order-preserving casts; None for anything else."""
    node, kids = t
    kind = _kind(node)
    if kind == "AttributeReference":
        return node["name"]
    if kind == "GetStructField" and kids:
        inner = _path(kids[0])
        name = node.get("name") or str(node.get("ordinal"))
        return f"{inner}.{name}" if inner else None
    if kind == "Cast" and kids:
        to = str(node.get("dataType"))
        return _path(kids[0]) if to in ("long", "integer", "double", "timestamp_ntz", "decimal") or "bigint" in to else None
    return None


def _literal(t: tuple):
    import datetime

    node, kids = t
    if _kind(node) == "Cast" and kids:
        return _literal(kids[0])
    if _kind(node) != "Literal" or node.get("value") is None:
        return None
    value, kind = node["value"], str(node.get("dataType"))
    if kind in ("integer", "long", "short", "byte"):
        return int(value)
    if kind in ("double", "float"):
        return float(value)
    if kind in ("timestamp", "timestamp_ntz"):
        text = str(value)
        return datetime.datetime(1970, 1, 1) + datetime.timedelta(microseconds=int(text)) if text.lstrip("-").isdigit() else datetime.datetime.fromisoformat(text)
    if kind == "date":
        text = str(value)
        return datetime.date(1970, 1, 1) + datetime.timedelta(days=int(text)) if text.lstrip("-").isdigit() else datetime.date.fromisoformat(text)
    return str(value) if kind == "string" else None


def _any_column(t: tuple) -> str:
    node, kids = t
    return node["name"] if _kind(node) == "AttributeReference" else next((c for k in kids if (c := _any_column(k)) != "*"), "*")


def _condition(t: tuple):
    node, kids = t
    kind = _kind(node)
    if kind in ("And", "Or"):
        return (And if kind == "And" else Or)(tuple(_condition(k) for k in kids))
    if kind == "Not":
        return Not(_condition(kids[0]))
    if kind in ("IsNull", "IsNotNull") and _path(kids[0]):
        return Atom(_path(kids[0]), "is_null" if kind == "IsNull" else "not_null")
    if kind in _COMPARE:
        path, value = _path(kids[0]), _literal(kids[1])
        if path is None or value is None:
            path, value, kind = _path(kids[1]), _literal(kids[0]), _FLIP[kind]
        if path is not None and value is not None:
            lo, hi, incl = _COMPARE[kind]
            return Atom(path, "range", value if lo else None, value if hi else None, incl or not lo, incl or not hi)
    if kind == "In" and _path(kids[0]) and all(_literal(k) is not None for k in kids[1:]):
        return Atom(_path(kids[0]), "in_set", values=tuple(_literal(k) for k in kids[1:]))
    if kind == "StartsWith" and _path(kids[0]) and _literal(kids[1]) is not None:
        return Atom(_path(kids[0]), "prefix", _literal(kids[1]))
    return Atom(_any_column(t), "opaque", text=kind)


def capture_scans(df: DataFrame) -> list[CapturedScan]:
    """One record for each file relation of the optimised plan: columns that are read, and the filter right above."""
    plan = json.loads(df._jdf.queryExecution().optimizedPlan().toJSON())
    tree, _ = _tree(plan)
    out: list[CapturedScan] = []

    def names(fields) -> list[str]:
        return [x["name"] for part in fields for x in (part if isinstance(part, list) else [part]) if isinstance(x, dict) and "name" in x and _kind(x) == "AttributeReference"]

    def walk(t: tuple, above: dict | None, project: list[str]) -> None:
        node, kids = t
        kind = _kind(node)
        if kind == "LogicalRelation":
            form = normalise(_condition(_tree(above["condition"])[0])) if above else NormalForm()
            every = names(node.get("output", []))
            used = {a.path.split(".")[0] for c in form.clauses for a in c} | set(project)
            out.append(CapturedScan([c for c in every if not project or c in used], form))
            return
        own = project
        if kind == "Project":
            own = sorted({x["name"] for part in node.get("projectList", []) for x in part if _kind(x) == "AttributeReference"})
        for k in kids:
            walk(k, node if kind == "Filter" else None, own if kind in ("Project", "Filter") else [])

    walk(tree, None, [])
    return out


def scan_counters(df: DataFrame) -> dict[str, int]:
    """Files, bytes and rows that the scans of a plan read. The plan is run where the data lie; one count comes back."""
    df._jdf.queryExecution().toRdd().count()
    total = {"numFiles": 0, "filesSize": 0, "numOutputRows": 0}

    def walk(p) -> None:
        name = p.nodeName()
        if name.startswith("AdaptiveSparkPlan"):
            walk(p.executedPlan())
            return
        if name.startswith("Scan "):
            m = p.metrics()
            for k in total:
                if m.contains(k):
                    total[k] += m.apply(k).value()
        if "QueryStage" in name:
            walk(p.plan())
        kids = p.children()
        for i in range(kids.size()):
            walk(kids.apply(i))

    walk(df._jdf.queryExecution().executedPlan())
    return total
