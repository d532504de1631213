"""Step tests as columns, and the one scan that all steps of a query share."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..query.tree import CHILD, AllOf, AnyOf, Node, Pred, Step, Twig, holds

#: Stands for "none after": least and greatest pass over nulls, so a missing successor must be a number.
FAR = 2**63 - 1


def tag_filter(step: Step) -> Column:
    return F.lit(True) if step.tag == "*" else F.col("tag") == step.tag


def _numeric(v: object) -> bool:
    return isinstance(v, (int, float)) and not isinstance(v, bool)


def value_filter(pred: Pred | None, value: Column | None = None, number: Column | None = None) -> Column:
    """A typed comparison that the Parquet scan can take over; of the columns value and num_value, unless others are given."""
    value, number = F.col("value") if value is None else value, F.col("num_value") if number is None else number
    if pred is None:
        return F.lit(True)
    v, op = pred.value, pred.op
    several = op in ("in", "between")
    col = number if (all(map(_numeric, v)) if several else _numeric(v)) else value
    if op == "in":
        return col.isin(list(v))
    if op == "between":
        return col.between(v[0], v[1])
    if op == "like":
        return value.like(v)
    if op == "rlike":
        return value.rlike(v)
    tests = {"=": col == v, "!=": col != v, "<": col < v, "<=": col <= v, ">": col > v, ">=": col >= v}
    return tests[op]


def level_filter(step: Step, twig: Twig) -> Column:
    """A root on the child axis stands at level 1; a step stands as deep as the steps above it at least."""
    depth, up = 1, twig.step_parent(step)
    while up is not None:
        depth, up = depth + 1, twig.step_parent(up)
    if twig.is_root(step):
        return F.col("level") == 1 if step.axis == CHILD else F.lit(True)
    return F.col("level") >= depth


def step_test(step: Step, twig: Twig) -> Column:
    return tag_filter(step) & F.coalesce(value_filter(step.pred), F.lit(False)) & level_filter(step, twig)


def scan_predicate(twig: Twig) -> Column:
    """What any step lets through; tags come apart, so that a store by tag is pruned."""
    tests = reduce(lambda a, b: a | b, (tag_filter(s) & value_filter(s.pred) for s in twig.steps))
    tags = {s.tag for s in twig.steps}
    return tests if "*" in tags else F.col("tag").isin(sorted(tags)) & tests


def bit(kind: str, step: Step) -> str:
    return f"{kind}_{step.name}"


def membership(df: DataFrame, twig: Twig) -> DataFrame:
    """The elements that any step lets through, with a column in_<step> for each step."""
    keep = [c for c in ("doc_id", "start", "end", "level", "parent_start", "node_key", "anc") if c in df.columns]
    bits = {bit("in", s): step_test(s, twig) for s in twig.steps}
    return df.where(scan_predicate(twig)).select(*keep, *[c.alias(n) for n, c in bits.items()])


def formula_column(node: Node, truth) -> Column:
    """A block's logic over columns; an unknown bit is false."""
    if isinstance(node, Step):
        return F.coalesce(truth(node), F.lit(False))
    parts = [formula_column(c, truth) for c in node.children]
    return reduce((lambda a, b: a & b) if isinstance(node, AllOf) else (lambda a, b: a | b), parts)


def gate_column(node: Node, key) -> Column:
    """The key of a block's gate: least over OR, greatest over AND."""
    if isinstance(node, Step):
        return F.coalesce(key(node), F.lit(FAR))
    parts = [gate_column(c, key) for c in node.children]
    if len(parts) == 1:
        return parts[0]
    return F.greatest(*parts) if isinstance(node, AllOf) else F.least(*parts)


def needs_child_text(twig: Twig) -> Twig:
    """For trees whose values stand in text nodes: a step's test moves to a text below it that is not output."""

    def moved(n: Node) -> Node:
        kids = tuple(moved(c) for c in n.children)
        if not isinstance(n, Step):
            return type(n)(kids)
        if n.pred is None:
            return Step(n.tag, n.axis, None, kids, n.name)
        return Step(n.tag, n.axis, None, (*kids, AnyOf((Step("#text", CHILD, n.pred, (), f"{n.name}_text"),))), n.name)

    return Twig(moved(twig.root), twig.last_name)  # type: ignore[arg-type]


__all__ = ["FAR", "bit", "formula_column", "gate_column", "holds", "level_filter", "membership", "needs_child_text", "scan_predicate", "step_test", "tag_filter", "value_filter"]
