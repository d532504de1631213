"""The sweep over documents of any size: starts are cut into ranges, and ranges are dealt out.

The first satisfied element after another is the next one of its own range or, if there is none,
the first of any later range.  A table of one row for each range that holds such elements carries
the latter; it is joined back on (document, range).  A document thus spreads over as many tasks as
it has ranges, and no element has to be copied for the cuts it crosses.  Each layer's marks are
written once before they are joined with themselves, so the work grows with the layers and not
with their product.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..query.tree import CHILD, DESCENDANT, Step, Twig
from .bits import FAR, bit, membership
from .lineage import cut
from .sweep import _settle, heights

WIDTH = 1 << 20


def _next_start(df: DataFrame, steps: list[Step]) -> DataFrame:
    own = Window.partitionBy("doc_id", "rng").orderBy(F.col("start").desc()).rowsBetween(Window.unboundedPreceding, -1)
    sat = {s.name: F.when(F.col(bit("sat", s)), F.col("start")) for s in steps}
    df = df.select("*", *[F.last(sat[s.name], ignorenulls=True).over(own).alias(bit("near", s)) for s in steps])
    firsts = df.groupBy("doc_id", "rng").agg(*[F.min(sat[s.name]).alias(bit("first", s)) for s in steps])
    later = Window.partitionBy("doc_id").orderBy(F.col("rng").desc()).rowsBetween(Window.unboundedPreceding, -1)
    far = firsts.select(F.col("doc_id").alias("f_doc"), F.col("rng").alias("f_rng"), *[F.last(bit("first", s), ignorenulls=True).over(later).alias(bit("far", s)) for s in steps])
    df = df.join(far, (F.col("doc_id") == F.col("f_doc")) & (F.col("rng") == F.col("f_rng")), "left").drop("f_doc", "f_rng")
    new = [F.coalesce(bit("near", s), bit("far", s), F.lit(FAR)).alias(bit("nx", s)) for s in steps]
    return df.select("*", *new).drop(*[bit(k, s) for s in steps for k in ("near", "far")])


def _children_hit(df: DataFrame, steps: list[Step]) -> DataFrame:
    any_hit = reduce(lambda a, b: a | b, (F.col(bit("sat", s)) for s in steps))
    hits = df.where(any_hit & F.col("parent_start").isNotNull()).groupBy(F.col("doc_id").alias("h_doc"), F.col("parent_start").alias("h_start")).agg(*[F.max(bit("sat", s)).alias(bit("ch", s)) for s in steps])
    out = df.join(hits, (F.col("doc_id") == F.col("h_doc")) & (F.col("start") == F.col("h_start")), "left").drop("h_doc", "h_start")
    return out.withColumns({bit("ch", s): F.coalesce(bit("ch", s), F.lit(False)) for s in steps})


def sweep_ranges(elements: DataFrame, twig: Twig, width: int = WIDTH) -> DataFrame:
    """sat_<step> columns as by the sweep."""
    df = membership(elements, twig).withColumn("rng", F.floor(F.col("start") / width))
    layers = heights(twig)
    for h in range(max(layers) + 1):
        steps = layers[h]
        kids = [c for s in steps for c in twig.step_children(s)]
        for axis, hit in ((CHILD, _children_hit), (DESCENDANT, _next_start)):
            if some := [c for c in kids if c.axis == axis]:
                df = hit(cut(df), some)
        df = _settle(df, steps).drop(*[bit(k, c) for c in kids for k in ("nx", "ch")])
    return df.drop("rng", *[bit("in", s) for s in twig.steps])
