"""match, measure and explain: the methods under one signature."""

from __future__ import annotations

import time
from dataclasses import dataclass
from statistics import mean

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from .functions.values import passes
from .kernel.engine import edge_distances, kernel_counters, kernel_twigs, only
from .plans.bits import needs_child_text
from .plans.decompose import binary_joins, split_match
from .plans.enumerate import output as put_out
from .plans.prune import guide, match_distance, pruned_sweep, tag_statistics, zone_map
from .plans.sweep import satisfy
from .query.parser import parse_twig
from .query.tree import Twig, formula_text, text_of, to_dnf
from .sources.store import run_noop
from .sources.trees import load_tree

METHODS = ("holistic_merge", "holistic_index", "split_merge", "split_index", "binary", "naive")


@dataclass
class Stats:
    tag_stats: DataFrame
    guide: DataFrame
    zone_map: DataFrame


def build_stats(elements: DataFrame, block: int = 200) -> Stats:
    return Stats(tag_statistics(elements), guide(elements), zone_map(elements, block))


def as_twig(twig: Twig | str) -> Twig:
    return parse_twig(twig) if isinstance(twig, str) else twig.simplify()


def match(
    elements: DataFrame, twig: Twig | str, method: str = "holistic_merge", engine: str = "dataframe", strategy: str = "auto", output: str = "twig",
    priority: str = "max_distance", distances: dict | None = None, page_rows: int = 200, buffer_pages: int = 64, how: str = "auto", value_mode: str = "inline", seed: int = 0,
) -> DataFrame:
    """What a query matches.

    method: holistic_merge, holistic_index, split_merge, split_index (the decomposed baselines),
    binary (edge-by-edge joins) or naive (the definition as semi joins).  engine: dataframe, or
    kernel for the cursor algorithms.  output: twig, last, exists or count.  An empty table gives
    no rows; an element without value passes no value test.
    """
    q = as_twig(twig)
    if value_mode == "node":
        q = needs_child_text(q)
    if method == "binary":
        return binary_joins(elements, q, output)
    if method == "naive":
        return put_out(satisfy(elements, q, "semijoin"), q, output, how)
    if engine == "kernel":
        return _kernel(elements, q, method, output, priority, distances, page_rows, buffer_pages, seed)
    if engine != "dataframe":
        raise ValueError("engine is dataframe or kernel")
    if method == "holistic_merge":
        return put_out(satisfy(elements, q, strategy), q, output, how)
    if method == "holistic_index":
        return put_out(pruned_sweep(elements, q), q, output, how)
    if method == "split_merge":
        return split_match(elements, q, output, "sweep" if strategy == "auto" else strategy, how)
    if method == "split_index":
        return split_match(elements, q, output, how=how, evaluate=pruned_sweep)
    raise ValueError(f"method is one of {METHODS}")


def _kernel(elements: DataFrame, q: Twig, method: str, output: str, priority: str, distances: dict | None, page_rows: int, buffer_pages: int, seed: int) -> DataFrame:
    kind = "merge" if method.endswith("merge") else "index"
    if method.startswith("holistic"):
        if kind == "index" and priority == "max_distance" and distances is None:
            distances = edge_distances(elements, q)
        return only(kernel_twigs(elements, q, kind, page_rows, buffer_pages, priority, distances, seed), q, output)
    names = [s.name for s in q.output_steps()]
    cols = ["doc_id", *[f"{n}_start" for n in names], *[f"{n}_key" for n in names]]
    union = None
    for part in q.decompose():
        found = kernel_twigs(elements, part, kind, page_rows, buffer_pages, priority, distances, seed).select(*cols)
        union = found if union is None else union.unionByName(found)
    return only(union.distinct(), q, output)


def measure(elements: DataFrame, twig: Twig | str, methods: tuple[str, ...] = METHODS[:4], runs: int = 3, priority: str = "max_distance", page_rows: int = 200, buffer_pages: int = 64) -> DataFrame:
    """(method, n_parts, elements_scanned, pages_read, pages_written, paths, paths_used, n_out, cpu_ms, wall_ms) of kernel runs.

    CPU time is the mean over `runs` runs after one that warms up; the baselines' figures are the sums of
    their parts.  n_out of a baseline counts before duplicates go.
    """
    q = as_twig(twig)
    distances = edge_distances(elements, q) if priority == "max_distance" else None
    rows = []
    for m in methods:
        kind = "merge" if m.endswith("merge") else "index"
        parts = [q] if m.startswith("holistic") else q.decompose()
        cpu, wall, total = [], [], None
        for k in range(runs + 1):
            began, sums = time.time(), None
            for part in parts:
                got = kernel_counters(elements, part, kind, page_rows, buffer_pages, priority, distances).agg(*[F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in ("elements_scanned", "pages_read", "pages_written", "paths", "paths_used", "n_out", "cpu_us")]).first().asDict()
                sums = got if sums is None else {n: sums[n] + got[n] for n in got}
            if k:
                cpu.append(sums["cpu_us"] / 1000)
                wall.append((time.time() - began) * 1000)
            total = sums
        rows.append((m, len(parts), *[int(total[c]) for c in ("elements_scanned", "pages_read", "pages_written", "paths", "paths_used", "n_out")], mean(cpu), mean(wall)))
    return elements.sparkSession.createDataFrame(rows, "method string, n_parts int, elements_scanned long, pages_read long, pages_written long, paths long, paths_used long, n_out long, cpu_ms double, wall_ms double")


def spark_bytes(spark: SparkSession) -> tuple[int, int]:
    """Bytes that the tasks of this application have read from files and written to shuffles so far."""
    context = spark.sparkContext._jsc.sc()
    context.listenerBus().waitUntilEmpty()
    executors = context.statusStore().executorList(False)
    all_of = [executors.apply(k) for k in range(executors.size())]
    return sum(e.totalInputBytes() for e in all_of), sum(e.totalShuffleWrite() for e in all_of)


def measure_plans(elements: DataFrame, twig: Twig | str, methods: tuple[str, ...] = METHODS[:4], runs: int = 3, output: str = "last") -> DataFrame:
    """(method, n_parts, bytes_read, shuffle_bytes, n_out, wall_ms) of the DataFrame plans, run to their ends with nothing kept.

    Bytes are those of the last run; wall time is the mean of `runs` runs after one that warms up.
    Cached elements count as read from the cache.  Other work of the application must not run meanwhile.
    """
    q = as_twig(twig)
    spark = elements.sparkSession
    rows = []
    for m in methods:
        wall, n, used = [], 0, (0, 0)
        for k in range(runs + 1):
            seen, before, began = Observation(), spark_bytes(spark), time.time()
            run_noop(match(elements, q, m, output=output).observe(seen, F.count(F.lit(1)).alias("n")))
            if k:
                wall.append((time.time() - began) * 1000)
            n, after = seen.get["n"], spark_bytes(spark)
            used = (after[0] - before[0], after[1] - before[1])
        rows.append((m, len(q.decompose()) if m.startswith("split") else 1, *used, n, mean(wall)))
    return spark.createDataFrame(rows, "method string, n_parts int, bytes_read long, shuffle_bytes long, n_out long, wall_ms double")


def explain_twig(twig: Twig | str, elements: DataFrame | None = None, strategy: str = "auto") -> str:
    """The simplified query, its OR-blocks with their normal forms, its outputs, and the plan if elements are given."""
    q = as_twig(twig)
    lines = [f"query: {text_of(q.root)}", f"output steps: {', '.join(s.name for s in q.output_steps())}; last: {q.last_name}"]
    for block, members in q.or_blocks():
        lines.append(f"block: {formula_text(block)} over {', '.join(m.name for m in members)}; as OR of ANDs: {formula_text(to_dnf(block)[0])}")
    lines.append(f"decomposition: {q.count_disjuncts()} AND-only queries")
    if elements is not None:
        plan = put_out(satisfy(elements, q, strategy), q, "last")
        lines.append(plan._jdf.queryExecution().toString())
    return "\n".join(lines)


def twig_exists(pattern: str):
    """An Arrow scalar UDF: whether a document of markup matches.  For ad-hoc use; `match` reads encoded trees."""
    from pyspark.sql.functions import PandasUDFType, pandas_udf

    q = as_twig(pattern)

    @pandas_udf("boolean", functionType=PandasUDFType.SCALAR)
    def found(text):
        return text.map(lambda t: matches_markup(t or "", q))

    return found


def matches_markup(text: str, q: Twig) -> bool:
    from .kernel.holistic import MergeRun
    from .kernel.lists import ElementList
    from .sources.markup import encode

    rows = encode(text, 0)
    return bool(MergeRun(q, {s.name: ElementList([(r[1], r[2], r[3]) for r in rows if element_passes(r, s)]) for s in q.steps}).run().twigs)


def element_passes(row: tuple, s) -> bool:
    """A step's own test on a row of elements, as value_filter makes it for columns."""
    return s.tag in ("*", row[5]) and passes(s.pred, row[7], row[8])


def register_sql(spark) -> None:
    """Registers parse_markup(html) and twig_match(pattern, TABLE(elements) PARTITION BY doc_id ORDER BY start)."""
    from pyspark.sql.functions import udtf

    from .sources.markup import parse_markup_function

    parse_markup_function(spark)

    @udtf(returnType="doc_id bigint, start bigint")
    class TwigMatch:
        def __init__(self):
            self.rows, self.doc, self.pattern = [], None, None

        def eval(self, pattern: str, row):
            self.doc, self.pattern = row["doc_id"], pattern
            self.rows.append((row["doc_id"], row["start"], row["end"], row["level"], None, row["tag"], None, row["value"], row["num_value"]))

        def terminate(self):
            if self.rows:
                from grovespan.api import as_twig, element_passes
                from grovespan.kernel.holistic import MergeRun
                from grovespan.kernel.lists import ElementList

                q = as_twig(self.pattern)
                found = MergeRun(q, {s.name: ElementList([(r[1], r[2], r[3]) for r in self.rows if element_passes(r, s)]) for s in q.steps}).run().twigs
                at = [s.name for s in q.output_steps()].index(q.last_name)
                for start in sorted({t[at] for t in found}):
                    yield self.doc, start

    spark.udtf.register("twig_match", TwigMatch)


__all__ = ["METHODS", "Stats", "as_twig", "build_stats", "explain_twig", "load_tree", "match", "match_distance", "measure", "register_sql", "twig_exists"]
