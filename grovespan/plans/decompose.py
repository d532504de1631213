"""The baselines: an AND-only query for each disjunct, and their union."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..query.tree import Twig
from .enumerate import output, same_columns
from .sweep import satisfy


def split_match(elements: DataFrame, twig: Twig, what: str = "twig", strategy: str = "sweep", how: str = "auto", limit: int = 4096, shared_scan: bool = False, evaluate=None) -> DataFrame:
    """Each disjunct's own scan, exchange and sort; then distinct, as disjuncts overlap.

    `shared_scan` keeps the elements that any disjunct needs in memory between them.
    """
    from .bits import scan_predicate

    if shared_scan:
        elements = elements.where(scan_predicate(twig)).persist()
    names = [s.name for s in twig.output_steps()]
    parts = []
    for part in twig.decompose(limit):
        marked = evaluate(elements, part) if evaluate else satisfy(elements, part, strategy)
        if what in ("twig", "count"):
            # Members chosen from an OR became plain steps; what they add to a row is projected away.
            found = output(marked, only_outputs(part, names), "twig", how)
            parts.append(found.select("doc_id", *[f"{n}_start" for n in names], *[f"{n}_key" for n in names]))
        else:
            parts.append(output(marked, part, what, how))
    union = same_columns(parts).distinct()
    if what == "count":
        return union.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n"))
    return union


def only_outputs(part: Twig, names: list[str]) -> Twig:
    """The disjunct's tree of the given steps; whether they are satisfied is settled already."""
    from ..query.tree import Step

    def kept(s: Step) -> Step:
        return Step(s.tag, s.axis, s.pred, tuple(kept(c) for c in s.children if isinstance(c, Step) and c.name in names), s.name)

    return Twig(kept(part.root), part.last_name)


def binary_joins(elements: DataFrame, twig: Twig, what: str = "twig", how: str = "range") -> DataFrame:
    """Edge by edge, without settling anything first: every edge is an inner join over all candidates.

    Each disjunct joins all its steps; distinct output rows are taken at the end.
    """
    from .bits import membership
    from .enumerate import _named, join_child, join_descendant

    names = [s.name for s in twig.output_steps()]
    parts = []
    for part in twig.decompose():
        base = membership(elements, part)
        root = part.root
        out = base.where(f"in_{root.name}").select("doc_id", F.col("start").alias(f"{root.name}_start"), F.col("end").alias(f"{root.name}_end"), F.col("node_key").alias(f"{root.name}_key"))
        for s in part.steps[1:]:
            up = part.step_parent(s)
            side = base.where(f"in_{s.name}").select(F.col("doc_id").alias("c_doc"), F.col("start").alias("c_start"), F.col("end").alias("c_end"), F.col("parent_start").alias("c_up"), F.col("node_key").alias("c_key"))
            joined = join_child(out, side, f"{up.name}_start") if s.axis == "/" else join_descendant(out, side, how, p_start=f"{up.name}_start", p_end=f"{up.name}_end")
            out = _named(joined, s)
        parts.append(out.select("doc_id", *[f"{n}_start" for n in names], *[f"{n}_key" for n in names]))
    rows = same_columns(parts).distinct()
    if what == "twig":
        return rows
    if what == "last":
        return rows.select("doc_id", F.col(f"{twig.last_name}_start").alias("start"), F.col(f"{twig.last_name}_key").alias("node_key")).distinct()
    return rows.select("doc_id").distinct() if what == "exists" else rows.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n"))
