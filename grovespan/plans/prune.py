"""Index use as a plan: first the documents that can match, then the sweep over those alone.

Each selective leaf gives the documents that hold it; AND intersects, OR unites, and an OR-block is
reduced as a whole, since pruning by one of its members alone would lose answers of the others.
On a store laid out by tag and value only the leaves' own files are read for this.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..query.tree import AllOf, Node, Step, Twig
from .bits import step_test
from .sweep import sweep


def candidates(elements: DataFrame, twig: Twig, selective: set[str] | None = None) -> DataFrame | None:
    """(doc_id) of documents that hold what the query needs of its selective steps; None if nothing restricts them.

    By default a step is selective if it has a value test.
    """
    chosen = {s.name for s in twig.steps if s.pred is not None} if selective is None else selective

    def docs(n: Node) -> DataFrame | None:
        if isinstance(n, Step):
            own = elements.where(step_test(n, twig)).select("doc_id").distinct() if n.name in chosen else None
            return both([own, *map(docs, n.children)])
        if isinstance(n, AllOf):
            return both(list(map(docs, n.children)))
        parts = list(map(docs, n.children))
        if any(p is None for p in parts):
            return None  # a member that restricts nothing lets every document through
        return reduce(lambda a, b: a.unionByName(b), parts).distinct()

    def both(parts: list[DataFrame | None]) -> DataFrame | None:
        some = [p for p in parts if p is not None]
        return reduce(lambda a, b: a.join(b, "doc_id", "left_semi"), some) if some else None

    return docs(twig.root)


def pruned_sweep(elements: DataFrame, twig: Twig, selective: set[str] | None = None) -> DataFrame:
    """sat_<step> columns as by the sweep, over candidate documents only; Spark's own size check decides on a broadcast."""
    found = candidates(elements, twig, selective)
    return sweep(elements if found is None else elements.join(found, "doc_id", "left_semi"), twig)


def zone_map(elements: DataFrame, block: int = 200) -> DataFrame:
    """(tag, doc_id, block, first_start, last_start, max_end, n): what a cursor needs to skip blocks of a list."""
    from pyspark.sql import Window

    w = Window.partitionBy("tag", "doc_id").orderBy("start")
    placed = elements.select("tag", "doc_id", "start", "end", F.floor((F.row_number().over(w) - 1) / block).alias("block"))
    return placed.groupBy("tag", "doc_id", "block").agg(F.min("start").alias("first_start"), F.max("start").alias("last_start"), F.max("end").alias("max_end"), F.count(F.lit(1)).alias("n"))


def tag_statistics(elements: DataFrame) -> DataFrame:
    return elements.groupBy("tag").agg(F.count(F.lit(1)).alias("n"), F.countDistinct("doc_id").alias("n_docs"), F.max("level").alias("max_level"))


def guide(elements: DataFrame) -> DataFrame:
    """(parent_tag, tag, n): which tags stand under which."""
    up = elements.select(F.col("doc_id").alias("u_doc"), F.col("start").alias("u_start"), F.col("tag").alias("parent_tag"))
    return elements.where("parent_start IS NOT NULL").join(up, (F.col("doc_id") == F.col("u_doc")) & (F.col("parent_start") == F.col("u_start"))).groupBy("parent_tag", "tag").agg(F.count(F.lit(1)).alias("n"))


def match_distance(elements: DataFrame, twig: Twig) -> DataFrame:
    """(parent, child, avg_distance, matches) for each edge of the query.

    The distance of an edge is the mean gap between the starts of consecutive parents that have a
    match, by document and weighed by the number of gaps.
    """
    from ..query.tree import Step as S

    parts = []
    for c in twig.steps[1:]:
        p = twig.step_parent(c)
        edge = Twig(S(p.tag, p.axis, p.pred, (S(c.tag, c.axis, c.pred, (), c.name),), p.name))
        hit = sweep(elements, edge).where(f"sat_{p.name}").groupBy("doc_id").agg(F.count(F.lit(1)).alias("m"), (F.max("start") - F.min("start")).alias("span"))
        parts.append(hit.agg(F.sum("span").alias("spans"), F.sum(F.col("m") - 1).alias("gaps"), F.sum("m").alias("matches")).select(F.lit(p.name).alias("parent"), F.lit(c.name).alias("child"), F.when(F.col("gaps") > 0, F.col("spans") / F.col("gaps")).alias("avg_distance"), F.coalesce("matches", F.lit(0)).alias("matches")))
    return reduce(lambda a, b: a.unionByName(b), parts)
