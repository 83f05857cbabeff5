"""Small path queries over a coded forest, as chains of containment semi-joins.

path := step+; step := ('/' | '//') (label | '*') predicate*; predicate := '[' label op literal ']' | '[' path ']' | '[n]'.
op is = (equal), ~ (contains) or != ; a literal is quoted or a number.  '//' is any depth, '/' the next one down.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..joins.horizontal import height_split_join
from ..joins.common import as_form

_STEP = re.compile(r"(//?)([A-Za-z_#][\w#-]*|\*)")
_TEST = re.compile(r"""\s*([A-Za-z_#][\w#-]*)\s*(!=|=|~)\s*(?:"([^"]*)"|'([^']*)'|([\w.-]+))\s*\Z""")


@dataclass(frozen=True)
class Test:
    label: str
    op: str
    literal: str


@dataclass(frozen=True)
class Step:
    axis: str
    label: str
    predicates: tuple = ()


def parse(path: str) -> list[Step]:
    steps, at = [], 0
    while at < len(path):
        m = _STEP.match(path, at)
        if not m:
            raise ValueError(f"no step at {path[at:]!r}")
        at, predicates = m.end(), []
        while at < len(path) and path[at] == "[":
            depth, end = 0, at
            for end in range(at, len(path)):
                depth += {"[": 1, "]": -1}.get(path[end], 0)
                if not depth:
                    break
            if depth:
                raise ValueError(f"an open bracket in {path!r}")
            inside = path[at + 1 : end]
            at = end + 1
            if inside.strip().isdigit():
                predicates.append(int(inside))
            elif t := _TEST.match(inside):
                predicates.append(Test(t[1], t[2], next(x for x in t.groups()[2:] if x is not None)))
            else:
                predicates.append(tuple(parse(inside if inside.startswith("/") else "/" + inside)))
        steps.append(Step("descendant" if m[1] == "//" else "child", m[2], tuple(predicates)))
    return steps


def _pairs(axis: str):
    def pairs(a: DataFrame, d: DataFrame) -> DataFrame:
        found = height_split_join(a, d, "explode", on_tree=True)
        return found.where(F.col("d_depth") == F.col("a_depth") + 1) if axis == "child" else found

    return pairs


def _narrow(nodes: DataFrame, step: Step) -> DataFrame:
    out = nodes if step.label == "*" else nodes.where(F.col("label") == step.label)
    for p in step.predicates:
        if isinstance(p, int):
            out = out.where(F.col("ordinal") == p - 1)
        elif isinstance(p, Test):
            value = F.col("value")
            test = {"=": value == p.literal, "!=": value != p.literal, "~": value.contains(p.literal)}[p.op]
            out = as_form(_pairs("child"), out, nodes.where((F.col("label") == p.label) & test), "left_semi", True)
        else:
            inner = nodes
            below = None
            for s in reversed(p):
                here = _narrow(inner, s)
                if below is not None:
                    here = as_form(_pairs(below[0]), here, below[1], "left_semi", True)
                below = (s.axis, here)
            out = as_form(_pairs(below[0]), out, below[1], "left_semi", True)
    return out


def path_query(nodes: DataFrame, path: str) -> DataFrame:
    """The nodes (tree_id, code, depth, label, value, ordinal, ...) that the last step reaches, each once."""
    steps = parse(path)
    found = _narrow(nodes, steps[0])
    if steps[0].axis == "child":
        found = found.where("depth = 1")
    for step in steps[1:]:
        found = as_form(_pairs(step.axis), found, _narrow(nodes, step), "desc_semi", True)
    return found


def twig_query(root: DataFrame, branches: list[tuple[str, DataFrame]], on_tree: bool = False) -> DataFrame:
    """The roots that hold a node of every branch: (axis, nodes) each."""

    def pairs(axis: str):
        return lambda a, d: (lambda f: f.where(F.col("d_depth") == F.col("a_depth") + 1) if axis == "child" else f)(height_split_join(a, d, "explode", on_tree=on_tree))

    for axis, nodes in branches:
        root = as_form(pairs(axis), root, nodes, "left_semi", on_tree)
    return root
