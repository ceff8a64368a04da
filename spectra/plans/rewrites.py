"""Trees of transforms and their rewriting before any DataFrame is made."""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass
from typing import Any

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .planner import TransformPlan


@dataclass(frozen=True)
class Source:
    points: Any


@dataclass(frozen=True)
class Scale:
    by: float
    child: Any


@dataclass(frozen=True)
class Transform:
    plan: TransformPlan
    child: Any


@dataclass(frozen=True)
class Sum:
    children: tuple


def simplify(node):
    """A scaled transform undoes its opposite; scales meet and move outward; sums of equal transforms transform once."""
    if isinstance(node, Scale):
        child = simplify(node.child)
        if isinstance(child, Scale):
            return simplify(Scale(node.by * child.by, child.child))
        return child if node.by == 1 else Scale(node.by, child)
    if isinstance(node, Transform):
        child = simplify(node.child)
        if isinstance(child, Scale):
            return simplify(Scale(child.by, Transform(node.plan, child.child)))
        if isinstance(child, Transform) and child.plan.n == node.plan.n and child.plan.sign == -node.plan.sign:
            n, scaled = node.plan.n, node.plan.scale + child.plan.scale
            return simplify(Scale(float(n) ** (1 - scaled), child.child))
        return Transform(node.plan, child)
    if isinstance(node, Sum):
        children = tuple(simplify(c) for c in node.children)
        if len(children) > 1 and all(isinstance(c, Transform) and c.plan == children[0].plan for c in children):
            return Transform(children[0].plan, Sum(tuple(c.child for c in children)))
        return children[0] if len(children) == 1 else Sum(children)
    return node


def build(node) -> DataFrame:
    """The DataFrame of a tree."""
    from ..operators import methods

    if isinstance(node, Source):
        return node.points
    if isinstance(node, Scale):
        return build(node.child).withColumns({c: F.col(c) * node.by for c in ("re", "im")})
    if isinstance(node, Sum):
        out = build(node.children[0])
        for c in node.children[1:]:
            out = out.unionByName(build(c))
        return out.groupBy("series_id", "idx").agg(F.sum("re").alias("re"), F.sum("im").alias("im"))
    p = node.plan
    if p.method == "library":
        return methods.library_fft(build(node.child), p.n, p.sign, p.scale)
    options = {"sign": p.sign, "scale": p.scale, "kernel": p.kernel, "io_rows": p.io_rows, "vec_rows": p.vec_rows}
    if p.method == "minimal_scratch":
        return methods.minimal_scratch(build(node.child), p.n, **options)
    run = methods.two_pass if p.method == "two_pass" else methods.four_step
    return run(build(node.child), p.n, n1=p.n1, n2=p.n2, root_scheme=p.roots, **options)


def plan_map(plan: TransformPlan) -> Column:
    """The plan's parameters as a map column."""
    return F.create_map(*[F.lit(str(x)) for pair in asdict(plan).items() for x in pair])


def plan_json(plan: TransformPlan) -> str:
    return json.dumps(asdict(plan) | {"task_bytes": plan.task_bytes})
