"""Operators around matching: semi and anti joins, aggregates, windows, ranks and sets over elements and matches."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans.bits import bit, formula_column
from ..plans.enumerate import join_child, join_descendant
from ..plans.sweep import _children_hit, _next_start, sweep
from ..query.tree import CHILD, AllOf, Step, Twig

# --- joins


def exists_under(p: DataFrame, c: DataFrame, axis: str) -> DataFrame:
    """Elements of p (doc_id, p_start, p_end) with some element of c (c_doc, c_start, c_up) under them."""
    on = F.col("doc_id") == F.col("c_doc")
    on = on & ((F.col("p_start") == F.col("c_up")) if axis == CHILD else (F.col("p_start") < F.col("c_start")) & (F.col("c_start") < F.col("p_end")))
    return p.join(c, on, "left_semi")


def not_matching(docs: DataFrame, matched: DataFrame) -> DataFrame:
    """Documents (doc_id) that a query does not match."""
    return docs.join(matched.select("doc_id").distinct(), "doc_id", "left_anti")


def with_optional(matches: DataFrame, branch: DataFrame, step: str, axis: str = CHILD) -> DataFrame:
    """Matches with an optional branch (c_doc, c_start, c_up, ...) beside <step>_start and <step>_end, null where there is none."""
    on = F.col("doc_id") == F.col("c_doc")
    on = on & ((F.col(f"{step}_start") == F.col("c_up")) if axis == CHILD else (F.col(f"{step}_start") < F.col("c_start")) & (F.col("c_start") < F.col(f"{step}_end")))
    return matches.join(branch, on, "left").drop("c_doc")


def hint_broadcast(df: DataFrame, limit_rows: int = 100_000) -> DataFrame:
    """df marked for broadcast if it holds no more rows than the limit, else as it is: the size is counted, not assumed."""
    return F.broadcast(df) if df.limit(limit_rows + 1).count() <= limit_rows else df


def nearest_ancestor(p: DataFrame, c: DataFrame) -> DataFrame:
    """For each element of c (c_doc, c_start, c_anc ...) the innermost of p's elements around it, as p_start; null if none.

    One row for each element of p that contains it, of which the greatest start is the nearest.
    """
    found = join_descendant(p.select("doc_id", "p_start", "p_end"), c).groupBy(F.col("doc_id").alias("n_doc"), F.col("c_start").alias("n_start")).agg(F.max("p_start").alias("p_start"))
    return c.join(found, (F.col("c_doc") == F.col("n_doc")) & (F.col("c_start") == F.col("n_start")), "left").drop("n_doc", "n_start")


def nested_loop(p: DataFrame, c: DataFrame, limit_rows: int = 10_000) -> DataFrame:
    """All ancestor pairs by comparing within documents without any index; refuses more than a tiny input.  For tests."""
    if p.limit(limit_rows + 1).count() > limit_rows:
        raise ValueError("only for tiny inputs")
    return p.join(c, (F.col("doc_id") == F.col("c_doc")) & (F.col("p_start") < F.col("c_start")) & (F.col("c_start") < F.col("p_end")))


def shared_phrase(a: DataFrame, b: DataFrame) -> DataFrame:
    """(value, n): how often the values of a occur in b.  Both sides are added up first, so that a common value is no hot key."""
    left = a.where("value IS NOT NULL").select("value").distinct()
    right = b.where("value IS NOT NULL").groupBy("value").agg(F.count(F.lit(1)).alias("n"))
    return right.join(left, "value")


# --- aggregates


def truth_bits(elements: DataFrame, twig: Twig, step: str) -> DataFrame:
    """For each element of a step the bits of its children inside OR-blocks, and whether all its blocks hold.

    The rows are those that pass the step's own test; the children's bits are those of the sweep.
    """
    s = twig.by_name(step)
    members = [c for n in s.children if not isinstance(n, Step) for c in twig.step_children(n)]
    alone = Twig(Step(s.tag, s.axis, s.pred, tuple(n for n in s.children if not isinstance(n, Step)), s.name))
    df = sweep(elements, alone)
    kids = [alone.by_name(m.name) for m in members]
    if by_child := [k for k in kids if k.axis == CHILD]:
        df = _children_hit(df, by_child)
    if by_descent := [k for k in kids if k.axis != CHILD]:
        df = _next_start(df, by_descent)
    hit = {k.name: (F.col(bit("ch", k)) if k.axis == CHILD else F.col(bit("nx", k)) < F.col("end")) for k in kids}
    keyed = df.join(elements.where(F.col("tag") == s.tag).select(F.col("doc_id").alias("k_doc"), F.col("start").alias("k_start")), (F.col("doc_id") == F.col("k_doc")) & (F.col("start") == F.col("k_start")), "left_semi")
    all_blocks = formula_column(AllOf(alone.root.children), lambda k: hit[k.name])
    return keyed.select("doc_id", "start", *[F.coalesce(c, F.lit(False)).alias(f"hit_{n}") for n, c in hit.items()], all_blocks.alias("holds"))


def truth_maps(bits: DataFrame) -> DataFrame:
    """The bits of truth_bits as one map, for reading."""
    names = [c for c in bits.columns if c.startswith("hit_")]
    return bits.select("doc_id", "start", F.map_from_arrays(F.array(*[F.lit(n[4:]) for n in names]), F.array(*names)).alias("bits"), "holds")


def count_matches(m: DataFrame, by: list[str]) -> DataFrame:
    return m.groupBy(*by).agg(F.count(F.lit(1)).alias("n"))


def count_docs(m: DataFrame, approx: float | None = None) -> DataFrame:
    """Number of documents matched, exactly or within a relative error."""
    return m.agg((F.approx_count_distinct("doc_id", approx) if approx else F.count_distinct("doc_id")).alias("n_docs"))


def rollup_matches(m: DataFrame, dims: list[str]) -> DataFrame:
    return m.rollup(*dims).agg(F.count(F.lit(1)).alias("n"))


def cube_matches(m: DataFrame, dims: list[str]) -> DataFrame:
    return m.cube(*dims).agg(F.count(F.lit(1)).alias("n"), F.grouping_id().alias("grouping"))


def grouping_sets(m: DataFrame, sets: list[list[str]], dims: list[str]) -> DataFrame:
    return m.groupingSets([[F.col(c) for c in s] for s in sets], *dims).agg(F.count(F.lit(1)).alias("n"))


def pivot_metric(df: DataFrame, row: str, column: str, value: str, columns: list) -> DataFrame:
    return df.groupBy(row).pivot(column, columns).agg(F.first(value))


def depth_hist(elements: DataFrame) -> DataFrame:
    return elements.groupBy("level").agg(F.count(F.lit(1)).alias("n"))


def list_sizes(elements: DataFrame, shares: list[float]) -> DataFrame:
    """Quantiles of the number of a tag's elements in a document."""
    return elements.groupBy("tag", "doc_id").agg(F.count(F.lit(1)).alias("n")).groupBy("tag").agg(F.percentile_approx("n", shares).alias("quantiles"))


# --- windows


def next_start(df: DataFrame, test: Column, name: str = "nx") -> DataFrame:
    """The start of the first element after each that passes a test; linear, as it runs over descending starts."""
    w = Window.partitionBy("doc_id").orderBy(F.col("start").desc()).rowsBetween(Window.unboundedPreceding, -1)
    return df.withColumn(name, F.last(F.when(test, F.col("start")), ignorenulls=True).over(w))


def rank_siblings(elements: DataFrame) -> DataFrame:
    return elements.withColumn("sibling", F.row_number().over(Window.partitionBy("doc_id", "parent_start").orderBy("start")))


def offsets(df: DataFrame, by: list[str], order: list[str], width: str) -> DataFrame:
    w = Window.partitionBy(*by).orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    return df.withColumn("offset", F.coalesce(F.sum(width).over(w), F.lit(0)))


def running_end(elements: DataFrame) -> DataFrame:
    """The greatest end before each element: smaller than its start where nothing is open."""
    return elements.withColumn("open_end", F.max("end").over(Window.partitionBy("doc_id").orderBy("start").rowsBetween(Window.unboundedPreceding, -1)))


def gaps(m: DataFrame) -> DataFrame:
    """The distance to the match before in the document."""
    return m.withColumn("gap", F.col("start") - F.lag("start").over(Window.partitionBy("doc_id").orderBy("start")))


def rank_docs(counts: DataFrame, by: list[str], tiles: int = 4) -> DataFrame:
    """Documents ranked by their matches (n) within `by`, which must part the data."""
    w = Window.partitionBy(*by).orderBy(F.col("n").desc())
    return counts.select("*", F.rank().over(w).alias("rank"), F.dense_rank().over(w).alias("dense_rank"), F.ntile(tiles).over(w).alias("tile"), F.percent_rank().over(w).alias("percent_rank"))


def matches_last_hours(df: DataFrame, key: str, us: Column, hours: int) -> DataFrame:
    """How many rows of the key lie in the hours up to each row, itself included."""
    w = Window.partitionBy(key).orderBy(us).rangeBetween(-hours * 3_600_000_000, 0)
    return df.withColumn("n_last", F.count(F.lit(1)).over(w))


# --- order, limits, sets


def in_doc_order(m: DataFrame) -> DataFrame:
    return m.orderBy("doc_id", *[c for c in m.columns if c == "start" or c.endswith("_start")])


def top_docs(counts: DataFrame, k: int) -> DataFrame:
    return counts.orderBy(F.col("n").desc(), "doc_id").limit(k)


def first_k(m: DataFrame, k: int) -> DataFrame:
    w = Window.partitionBy("doc_id").orderBy("start")
    return m.withColumn("rn", F.row_number().over(w)).where(F.col("rn") <= k).drop("rn")


def docs_both(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.select("doc_id").intersect(b.select("doc_id"))


def docs_only(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.select("doc_id").subtract(b.select("doc_id"))


def union_results(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.distinct()


# --- events


def micros(c: str = "ts") -> Column:
    """Microseconds of a timestamp without zone, whatever the session's zone."""
    return F.expr(f"timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', cast({c} AS TIMESTAMP_NTZ))")


def is_wanted() -> Column:
    return (F.col("event_type") == "error") | ((F.col("event_type") == "purchase") & (F.col("value") > 50))


def session_matches(events: DataFrame, minutes: int) -> DataFrame:
    """(user_id, session_us, n_events) of sessions with an error or a large purchase; a gap of `minutes` parts sessions."""
    sessions = events.groupBy("user_id", F.session_window("ts", f"{minutes} minutes").alias("s")).agg(F.count(F.lit(1)).alias("n_events"), F.max(is_wanted()).alias("hit"))
    return sessions.where("hit").select("user_id", micros("s.start").alias("session_us"), "n_events")


def sliding_counts(events: DataFrame, hours: int = 6) -> DataFrame:
    marked = events.withColumn("ts_us", micros())
    return matches_last_hours(marked, "user_id", F.col("ts_us"), hours).select("user_id", "ts_us", "event_id", F.col("n_last").alias("n_last_6h"))


