"""Tags of a query: its tables, functions, predicates and class, from Catalyst's unresolved plan."""

from __future__ import annotations

import json
import re
from dataclasses import dataclass, field

from pyspark.sql import SparkSession

from trajengine.catalog import PREDICATES
from trajengine.geometry.wkt import from_wkt


@dataclass
class Predicate:
    name: str
    geom: list[tuple[float, float]] | None = None
    period: tuple[int, int] | None = None


@dataclass
class TaggedQuery:
    text: str
    kind: str = "range"
    tables: list[str] = field(default_factory=list)
    references: list[str] = field(default_factory=list)
    functions: list[str] = field(default_factory=list)
    predicates: list[Predicate] = field(default_factory=list)
    needs_trip: bool = False
    conjunctive: bool = True


def _nodes(spark: SparkSession, text: str) -> list[dict]:
    """All nodes of the plan, those inside expressions too."""
    plan = spark._jsparkSession.sessionState().sqlParser().parsePlan(text)
    out: list[dict] = []

    def walk(x) -> None:
        if isinstance(x, dict):
            if "class" in x:
                out.append(x)
            for v in x.values():
                walk(v)
        elif isinstance(x, list):
            for v in x:
                walk(v)

    walk(json.loads(plan.toJSON()))
    return out


def _names(value) -> list[str]:
    return re.findall(r"[\w]+", value) if isinstance(value, str) else [str(v) for v in value or ()]


def tag(spark: SparkSession, text: str, tables, references) -> TaggedQuery:
    """tables, references: names in the catalogue. Only predicates in a pure conjunction are tagged for pruning."""
    q = TaggedQuery(text)
    classes = set()
    for n in _nodes(spark, text):
        kind = n["class"].rpartition(".")[2]
        classes.add(kind)
        if kind == "UnresolvedRelation":
            name = _names(n.get("multipartIdentifier"))[-1]
            (q.tables if name in tables else q.references if name in references else []).append(name)
        elif kind == "UnresolvedFunction":
            q.functions.append(_names(n.get("nameParts"))[-1])
    q.conjunctive = not classes & {"Or", "Not", "Union", "ScalarSubquery", "Exists", "InSubquery"}
    where = re.search(r"\bwhere\b(.*)", text, re.IGNORECASE | re.DOTALL)
    if q.conjunctive and where:
        for m in re.finditer(r"intersects\(\s*[\w.]+\s*,\s*'(POLYGON[^']*)'\s*\)", where[1], re.IGNORECASE):
            q.predicates.append(Predicate("intersects", geom=from_wkt(m[1])))
        for m in re.finditer(r"overlaps\(\s*[\w.]+\s*,\s*period\(\s*(\d+)\s*,\s*(\d+)\s*\)\s*\)", where[1], re.IGNORECASE):
            q.predicates.append(Predicate("overlaps", period=(int(m[1]), int(m[2]))))
    selected = re.search(r"select(.*?)\bfrom\b", text, re.IGNORECASE | re.DOTALL)
    q.needs_trip = bool(selected and re.search(r"\btrip\b", selected[1], re.IGNORECASE))
    if {"GlobalLimit", "Sort"} <= classes and {"tw_avg", "distance"} & set(q.functions):
        q.kind = "knn"
    elif q.references:
        q.kind = "broadcast join"
    elif q.needs_trip:
        q.kind = "trajectory"
    return q


KNOWN = {p[0] for p in PREDICATES}
