"""Region codes: what one element's code says about another's, as columns."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..query.tree import CHILD, Step

ELEMENTS = T.StructType(
    [
        T.StructField("doc_id", T.LongType()),
        T.StructField("start", T.LongType()),
        T.StructField("end", T.LongType()),
        T.StructField("level", T.IntegerType()),
        T.StructField("parent_start", T.LongType()),
        T.StructField("tag", T.StringType()),
        T.StructField("kind", T.StringType()),
        T.StructField("value", T.StringType()),
        T.StructField("num_value", T.DoubleType()),
        T.StructField("node_key", T.StringType()),
        T.StructField("anc", T.ArrayType(T.LongType())),
    ]
)
COLUMNS = [f.name for f in ELEMENTS.fields]


def _at(prefix: str, name: str) -> Column:
    return F.col(f"{prefix}{name}")


def is_ancestor(u: str, v: str) -> Column:
    """Whether the element whose columns begin with u contains that of v; u and v are prefixes such as "p_" or "p."."""
    return (_at(u, "start") < _at(v, "start")) & (_at(v, "start") < _at(u, "end"))


def is_parent(u: str, v: str) -> Column:
    return is_ancestor(u, v) & (_at(u, "level") == _at(v, "level") - 1)


def ends_before(u: str, v: str) -> Column:
    """u holds neither v nor anything that starts after v."""
    return _at(u, "end") < _at(v, "start")


def edge_ok(step: Step, u: str, v: str) -> Column:
    return is_parent(u, v) if step.axis == CHILD else is_ancestor(u, v)


def validate_elements(df: DataFrame) -> DataFrame:
    """(doc_id, start, problem) of each element that breaks an invariant of region codes; one sort by document.

    Problems: `order` (start after end, or a text whose start is not its end), `duplicate` (a start
    borne twice), `crossing` (regions neither nested nor apart), `level` (not one below the parent),
    `parent` (parent_start is not the nearest element around it).
    """
    by_start = Window.partitionBy("doc_id").orderBy("start")
    before = by_start.rowsBetween(Window.unboundedPreceding, -1)
    # The nearest open element is the last before with a later end; of the open ones the innermost has the greatest start.
    marked = df.select("doc_id", "start", "end", "level", "parent_start", "kind").withColumns(
        {
            "prev_start": F.lag("start").over(by_start),
            "prev_end": F.lag("end").over(by_start),
            "open_ends": F.max("end").over(before),
        }
    )
    up = df.select(F.col("doc_id").alias("u_doc"), F.col("start").alias("u_start"), F.col("end").alias("u_end"), F.col("level").alias("u_level"))
    joined = marked.join(up, (F.col("doc_id") == F.col("u_doc")) & (F.col("parent_start") == F.col("u_start")), "left")
    inside_prev = F.col("start") < F.col("prev_end")
    problem = (
        F.when((F.col("start") > F.col("end")) | ((F.col("kind") == "text") & (F.col("start") != F.col("end"))), "order")
        .when(F.col("prev_start") == F.col("start"), "duplicate")
        .when(inside_prev & (F.col("end") > F.col("prev_end")), "crossing")
        .when(F.col("parent_start").isNotNull() & (F.col("u_start").isNull() | ~((F.col("u_start") < F.col("start")) & (F.col("end") <= F.col("u_end")))), "parent")
        .when(F.col("parent_start").isNull() & (F.coalesce(F.col("open_ends"), F.lit(-1)) > F.col("start")), "parent")
        .when(F.col("parent_start").isNotNull() & (F.col("level") != F.col("u_level") + 1), "level")
    )
    return joined.select("doc_id", "start", problem.alias("problem")).where(F.col("problem").isNotNull())
