"""From satisfied elements to output: paths, twigs, last steps, documents, counts."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..query.tree import CHILD, Step, Twig
from .bits import bit
from .lineage import cut
from .sweep import reach


def join_child(p: DataFrame, c: DataFrame, p_start: str = "p_start", c_up: str = "c_up") -> DataFrame:
    """Parents (doc_id, p_start ...) with their children (c_doc, c_start, c_up ...)."""
    return p.join(c, (F.col("doc_id") == F.col("c_doc")) & (F.col(p_start) == F.col(c_up))).drop("c_doc")


def join_descendant(p: DataFrame, c: DataFrame, how: str = "auto", width: int = 4096, p_start: str = "p_start", p_end: str = "p_end") -> DataFrame:
    """Elements (doc_id, p_start, p_end ...) with those inside them (c_doc, c_start, c_anc ...).

    `path`: an equi join on exploded ancestor arrays; `range`: an equi join on the document with a
    range left over; `bucket`: starts in buckets of `width` ticks, containers copied into each
    bucket they span, so that one huge document still spreads over many tasks.
    """
    if how == "auto":
        how = "path" if "c_anc" in c.columns else "range"
    within = (F.col(p_start) < F.col("c_start")) & (F.col("c_start") < F.col(p_end))
    if how == "path":
        return p.join(c.select("*", F.explode("c_anc").alias("c_above")), (F.col("doc_id") == F.col("c_doc")) & (F.col(p_start) == F.col("c_above"))).drop("c_doc", "c_above")
    if how == "range":
        return p.join(c, (F.col("doc_id") == F.col("c_doc")) & within).drop("c_doc")
    if how == "bucket":
        spread = p.select("*", F.explode(F.sequence(F.floor(F.col(p_start) / width), F.floor(F.col(p_end) / width))).alias("p_bucket"))
        return spread.join(c.withColumn("c_bucket", F.floor(F.col("c_start") / width)), (F.col("doc_id") == F.col("c_doc")) & (F.col("p_bucket") == F.col("c_bucket")) & within).drop("c_doc", "p_bucket", "c_bucket")
    raise ValueError(f"how is path, range or bucket, not {how!r}")


def _child_side(marked: DataFrame, s: Step) -> DataFrame:
    cols = [F.col("doc_id").alias("c_doc"), F.col("start").alias("c_start"), F.col("end").alias("c_end"), F.col("parent_start").alias("c_up"), F.col("node_key").alias("c_key")]
    if "anc" in marked.columns and s.axis != CHILD:
        cols.append(F.col("anc").alias("c_anc"))
    return marked.where(bit("sat", s)).select(*cols)


def _named(df: DataFrame, s: Step) -> DataFrame:
    return df.withColumnsRenamed({"c_start": f"{s.name}_start", "c_end": f"{s.name}_end", "c_key": f"{s.name}_key"}).drop("c_up", "c_anc")


def paths(marked: DataFrame, chain: list[Step], how: str = "auto") -> DataFrame:
    """(doc_id, <step>_start, <step>_end, <step>_key ...) of one root-to-leaf path of output steps."""
    root = chain[0]
    out = marked.where(bit("sat", root)).select("doc_id", F.col("start").alias(f"{root.name}_start"), F.col("end").alias(f"{root.name}_end"), F.col("node_key").alias(f"{root.name}_key"))
    for up, s in zip(chain, chain[1:]):
        side = _child_side(marked, s)
        out = join_child(out, side, f"{up.name}_start") if s.axis == CHILD else join_descendant(out, side, how, p_start=f"{up.name}_start", p_end=f"{up.name}_end")
        out = _named(out, s)
    return out


def merge_paths(parts: list[DataFrame], chains: list[list[Step]]) -> DataFrame:
    """Paths that agree on the steps they share, as twigs: equi joins on the document and the shared starts."""
    out, seen = parts[0], {s.name for s in chains[0]}
    for part, chain in zip(parts[1:], chains[1:]):
        shared = [s.name for s in chain if s.name in seen]
        drop = [f"{n}_{x}" for n in shared for x in ("end", "key")]
        out = out.join(part.drop(*drop), ["doc_id", *[f"{n}_start" for n in shared]])
        seen |= {s.name for s in chain}
    return out


def validate_paths(found: DataFrame, reports: DataFrame, step: Step) -> DataFrame:
    """Paths whose element of a step was reported: reports has doc_id, step and start."""
    r = reports.where(F.col("step") == step.name).select(F.col("doc_id").alias("r_doc"), F.col("start").alias("r_start"))
    return found.join(r, (F.col("doc_id") == F.col("r_doc")) & (F.col(f"{step.name}_start") == F.col("r_start")), "left_semi")


def twigs(marked: DataFrame, twig: Twig, how: str = "auto", keys: bool = True) -> DataFrame:
    """All output twigs: doc_id and for each output step its start and (with `keys`) its business key."""
    root = twig.root
    steps = twig.output_steps()
    if len(steps) > 1:
        # Each output step takes its elements from the marks; they are settled and written once, not once for each step.
        some = reduce(lambda a, b: a | b, (F.col(bit("sat", s)) for s in steps))
        cols = [c for c in ("doc_id", "start", "end", "level", "parent_start", "node_key", "anc") if c in marked.columns]
        marked = cut(marked.where(some).select(*cols, *[bit("sat", s) for s in steps]))
    out = marked.where(bit("sat", root)).select("doc_id", F.col("start").alias(f"{root.name}_start"), F.col("end").alias(f"{root.name}_end"), F.col("node_key").alias(f"{root.name}_key"))
    todo = [root]
    while todo:
        up = todo.pop(0)
        for s in twig.output_children(up):
            side = _child_side(marked, s)
            out = join_child(out, side, f"{up.name}_start") if s.axis == CHILD else join_descendant(out, side, how, p_start=f"{up.name}_start", p_end=f"{up.name}_end")
            out = _named(out, s)
            todo.append(s)
    names = [s.name for s in steps]
    return out.select("doc_id", *[f"{n}_start" for n in names], *[f"{n}_key" for n in names if keys])


def last_steps(marked: DataFrame, twig: Twig) -> DataFrame:
    """(doc_id, start, end, node_key) of the elements of the main path's last step, each once.

    Steps off the main path only filter, and they are settled already, so the way down is a window for each step.
    """
    chain = [twig.by_name(twig.last_name)]
    while (up := twig.step_parent(chain[0])) is not None:
        chain.insert(0, up)
    return reach(marked, twig, chain).where(bit("ok", chain[-1])).select("doc_id", "start", "end", "node_key")


def documents(marked: DataFrame, twig: Twig) -> DataFrame:
    return marked.where(bit("sat", twig.root)).select("doc_id").distinct()


def output(marked: DataFrame, twig: Twig, what: str, how: str = "auto") -> DataFrame:
    if what == "twig":
        return twigs(marked, twig, how)
    if what == "last":
        return last_steps(marked, twig)
    if what == "exists":
        return documents(marked, twig)
    if what == "count":
        return twigs(marked, twig, how, keys=False).groupBy("doc_id").agg(F.count(F.lit(1)).alias("n"))
    raise ValueError(f"output is twig, last, exists or count, not {what!r}")


def same_columns(parts: list[DataFrame]) -> DataFrame:
    return reduce(lambda a, b: a.unionByName(b), parts)
