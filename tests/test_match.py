import pytest
from pyspark.sql import functions as F

from grovespan.api import METHODS, build_stats, explain_twig, match, measure, measure_plans, register_sql, twig_exists
from grovespan.functions.regions import ELEMENTS, validate_elements
from grovespan.plans.enumerate import merge_paths, paths, twigs
from grovespan.plans.prune import candidates, pruned_sweep
from grovespan.plans.ranges import sweep_ranges
from grovespan.plans.sweep import reach, satisfy, sweep
from grovespan.query.parser import parse_twig
from grovespan.workloads.registry import MIXED_LINES, NESTED, NESTED_PATH

GOLDEN = [
    ("order_tree", "//order[status='F' and priority='1-URGENT']//line", "last", 385),
    ("order_tree", "//order[status='F' or priority='1-URGENT']//line", "last", 2757),
    ("order_tree", MIXED_LINES, "last", 2645),
    ("order_tree", "//order[status='F' or .//qty>=50]", "exists", 576),
    ("customer_tree", NESTED_PATH, "last", 576),
    ("order_tree", "//order[.//v<=1]//line[v<=1 or (flag='R' and qty<=5)]", "last", 7),
    ("order_tree", "//order[.//v<=5]//line[v<=5 or (flag='R' and qty<=5)]", "last", 37),
    ("page_tree", "//li", "last", 281),
    ("page_tree", "//b//p", "twig", 588),
    ("page_tree", "//b/p", "twig", 369),
    ("page_tree", "//p//p", "twig", 588),
    ("page_tree", "//p/p", "twig", 0),
    ("page_tree", "//b[.//b or .//a]//p", "twig", 464),
    ("page_tree", "//p[b[p[b]] or br]//p", "twig", 464),
    ("page_tree", "//p[.//b[.//p[.//b]] or .//br]//p", "twig", 588),
    ("doc_tree", "//document[lang='de' or (quality=1 and toxic=1)]", "exists", 39),
    ("conv_tree", "//conversation[.//role='system' or .//tno>=6]//turn[role='user']", "last", 24),
    ("visit_tree", "//visit[event[type='error' or (type='purchase' and val>50)]]//event[type='click']", "last", 105),
]


@pytest.mark.parametrize("tree,text,output,n", GOLDEN)
def test_golden_counts(trees, tree, text, output, n):
    assert match(trees(tree), text, output=output).count() == n


@pytest.mark.parametrize("strategy", ["sweep", "ancestors", "semijoin"])
@pytest.mark.parametrize("tree,text", [("page_tree", "//p[b[p[b]] or br]//p"), ("customer_tree", NESTED)])
def test_strategies_agree(trees, strategy, tree, text):
    assert match(trees(tree), text, strategy=strategy).count() == {"page_tree": 464, "customer_tree": 98}[tree]


@pytest.mark.parametrize("method", METHODS)
def test_methods_agree(trees, method):
    assert match(trees("order_tree"), MIXED_LINES, method, output="last").count() == 2645


@pytest.mark.parametrize("method", METHODS[:4])
def test_kernels_agree(trees, method):
    assert match(trees("customer_tree"), NESTED, method, engine="kernel").count() == 98
    assert match(trees("page_tree"), "//p[b[p[b]] or br]//p", method, engine="kernel").count() == 464


@pytest.mark.parametrize("width", [16, 1 << 20])
def test_ranges_of_any_width_agree(trees, width):
    for tree, text, n in (("customer_tree", NESTED, 98), ("page_tree", "//p[b[p[b]] or br]//p", 464)):
        q = parse_twig(text)
        assert twigs(sweep_ranges(trees(tree), q, width), q, "bucket").count() == n


def test_last_steps_and_projected_twigs_agree(trees):
    q = parse_twig(NESTED)
    e = trees("customer_tree")
    assert twigs(sweep(e, q), q).select("doc_id", "customer_start", "order_start", "line_start").distinct().count() == 93
    chain = [q.by_name(n) for n in ("customer", "order", "line")]
    assert reach(sweep(e, q), q, chain).where("ok_line").count() == match(e, q, output="twig").select("doc_id", "line_start").distinct().count()


def test_merged_paths_are_the_twigs(trees):
    q = parse_twig(NESTED)
    marked = sweep(trees("customer_tree"), q)
    chains = q.output_paths()
    assert merge_paths([paths(marked, c) for c in chains], chains).count() == 98


def test_value_modes_agree(trees):
    assert match(trees("order_tree", "node"), MIXED_LINES, output="last", value_mode="node").count() == 2645


def test_pruning_keeps_answers_and_drops_documents(trees):
    e, q = trees("order_tree"), parse_twig("//order[.//v<=10]//line[v<=10 or (flag='R' and qty<=5)]")
    kept = candidates(e, q).count()
    assert kept < e.select("doc_id").distinct().count()
    assert twigs(pruned_sweep(e, q), q).count() == twigs(sweep(e, q), q).count()
    assert candidates(e, parse_twig("//order[line or status='F']")) is None


@pytest.mark.parametrize("tree", ["order_tree", "customer_tree", "market_tree", "page_tree", "doc_tree", "bench_tree", "conv_tree", "visit_tree", "embedding_tree"])
def test_trees_keep_the_invariants(trees, tree):
    assert validate_elements(trees(tree)).count() == 0


def test_validation_finds_what_is_wrong(spark):
    rows = [(1, 0, 9, 1, None, "a", "element"), (1, 1, 4, 2, 0, "b", "element"), (1, 3, 6, 2, 0, "c", "element"), (1, 7, 8, 5, 0, "d", "element"), (2, 5, 4, 1, None, "e", "element")]
    df = spark.createDataFrame([(*r, None, None, None, []) for r in rows], ELEMENTS)
    assert {(r.doc_id, r.start): r.problem for r in validate_elements(df).collect()} == {(1, 3): "crossing", (1, 7): "level", (2, 5): "order"}


def test_tiny_tree_is_strict(spark):
    rows = [(1, 0, 7, 1, None, "a", "element"), (1, 1, 4, 2, 0, "a", "element"), (1, 2, 2, 3, 1, "#text", "text"), (1, 5, 6, 2, 0, "b", "element")]
    df = spark.createDataFrame([(*r, None, None, str(r[1]), []) for r in rows], ELEMENTS)
    assert {(r.a_start, r.a2_start) for r in match(df, "//a//a", how="range").collect()} == {(0, 1)}
    assert match(df, "//a[b]", how="range").collect()[0].a_start == 0
    assert match(df, "//a//b", how="range").count() == 1


def test_empty_elements_give_no_rows(spark):
    df = spark.createDataFrame([], ELEMENTS)
    for m in METHODS[:4]:
        assert match(df, "//a[b or c]//d", m).count() == 0
        assert match(df, "//a[b or c]//d", m, engine="kernel", distances={}).count() == 0


def test_plan_of_a_descendant_query_has_one_exchange_and_no_python(spark, trees, tmp_path):
    trees("order_tree").write.mode("overwrite").parquet(str(tmp_path / "e"))
    df = satisfy(spark.read.parquet(str(tmp_path / "e")), parse_twig("//order[.//qty>=50 or (.//flag='R' and .//size<=5)]//line"))
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange ") == 1 and plan.count("Sort [") == 1
    assert "Python" not in plan and "NestedLoop" not in plan and "Cartesian" not in plan
    pushed = plan[plan.index("PushedFilters: [") :][:200]
    assert "tag" in pushed and "ReadSchema" in plan and "node_key" in plan


def test_bucketed_store_needs_no_exchange(spark, trees, tmp_path):
    from grovespan.sources.store import write_bucketed, write_elements, write_value_index

    e = trees("order_tree")
    write_bucketed(e, "bucketed_elements", 4, str(tmp_path / "b"))
    q = parse_twig(MIXED_LINES.replace("status", ".//status").replace("priority", ".//priority"))
    df = sweep(spark.table("bucketed_elements"), q, distribute=False)
    assert "Exchange " not in df._jdf.queryExecution().executedPlan().toString()
    assert df.where("sat_order").count() == sweep(e, q).where("sat_order").count()
    write_elements(e, str(tmp_path / "t"))
    assert match(spark.read.parquet(str(tmp_path / "t")), MIXED_LINES, output="last").count() == 2645
    write_value_index(e, str(tmp_path / "v"), 4)
    assert match(spark.read.parquet(str(tmp_path / "v")), MIXED_LINES, output="last").count() == 2645
    spark.sql("DROP TABLE bucketed_elements")


def test_value_index_bears_bloom_filters(spark, tmp_path):
    from grovespan.sources.store import write_value_index

    rows = spark.range(60_000).selectExpr("id AS doc_id", "0L AS start", "'word' AS tag", "sha2(CAST(id AS STRING), 256) AS value")
    jvm = spark.sparkContext._jvm

    def filters(path):
        file = next(path.glob("*.parquet"))
        source = jvm.org.apache.parquet.hadoop.util.HadoopInputFile.fromPath(jvm.org.apache.hadoop.fs.Path(str(file)), spark.sparkContext._jsc.hadoopConfiguration())
        reader = jvm.org.apache.parquet.hadoop.ParquetFileReader.open(source)
        found = {c.getPath().toDotString(): c.getBloomFilterOffset() >= 0 for c in reader.getFooter().getBlocks().get(0).getColumns()}
        reader.close()
        return found

    write_value_index(rows, str(tmp_path / "plain"), 1)
    write_value_index(rows, str(tmp_path / "bloom"), 1, bloom_values=60_000)
    assert not any(filters(tmp_path / "plain").values())
    assert filters(tmp_path / "bloom") == {"doc_id": False, "start": False, "tag": False, "value": True}
    held = spark.read.parquet(str(tmp_path / "bloom"))
    assert held.where(F.col("value") == F.sha2(F.lit("777"), 256)).select("doc_id").first().doc_id == 777 and held.where("value = 'none'").count() == 0


def test_plans_are_measured(spark, trees, tmp_path):
    trees("order_tree").write.parquet(str(tmp_path / "e"))
    rows = {r.method: r for r in measure_plans(spark.read.parquet(str(tmp_path / "e")), MIXED_LINES, runs=1).collect()}
    assert {r.n_out for r in rows.values()} == {2645} and rows["split_merge"].n_parts == 2 and rows["holistic_merge"].n_parts == 1
    assert 0 < rows["holistic_merge"].shuffle_bytes < rows["split_merge"].shuffle_bytes
    assert 0 < rows["holistic_merge"].bytes_read < rows["split_merge"].bytes_read


def test_measures_have_the_expected_shape(trees):
    e = trees("market_tree")
    by_bound = {}
    for bound in (1, 50):
        rows = {r.method: r for r in measure(e, f"//market//line[.//v<={bound} or (.//v<={2 * bound} and .//qty<=2)]", runs=1).collect()}
        by_bound[bound] = rows
        assert rows["holistic_index"].elements_scanned < rows["holistic_merge"].elements_scanned < rows["split_merge"].elements_scanned
        assert rows["holistic_index"].pages_read <= rows["holistic_merge"].pages_read < rows["split_merge"].pages_read
    gain = {b: r["holistic_merge"].elements_scanned / r["holistic_index"].elements_scanned for b, r in by_bound.items()}
    assert gain[1] > gain[50]  # skipping pays more the more selective the values are


def test_sql_surface(spark, trees, sf):
    register_sql(spark)
    trees("order_tree").createOrReplaceTempView("elements")
    assert spark.sql(f'SELECT * FROM twig_match("{MIXED_LINES}", TABLE(SELECT * FROM elements) PARTITION BY doc_id ORDER BY start)').count() == 2645
    pages = spark.read.parquet(f"{sf}/pages.parquet")
    pages.createOrReplaceTempView("pages")
    assert spark.sql("SELECT count(*) FROM pages, LATERAL parse_markup(html)").first()[0] == 1801
    pattern = "//b[.//b or .//a]//p"
    assert pages.where(twig_exists(pattern)("html")).count() == match(trees("page_tree"), pattern, output="exists").count()
    assert "decomposition: 6" in explain_twig(NESTED)


def test_spark_xpath_agrees(spark, trees):
    """The same question put to Spark's own XPath on rebuilt XML."""
    leaf = F.concat(F.lit("<"), "tag", F.lit(">"), F.coalesce("value", F.lit("")), F.lit("</"), "tag", F.lit(">"))
    xml = trees("order_tree").where(F.col("tag").isin("status", "priority", "qty")).groupBy("doc_id").agg(F.concat(F.lit("<order>"), F.concat_ws("", F.sort_array(F.collect_list(leaf))), F.lit("</order>")).alias("x"))
    hit = xml.where(F.xpath_boolean("x", F.lit("/order[status='F' or (priority='1-URGENT' and .//qty>=50)]"))).select("doc_id")
    mine = match(trees("order_tree"), "//order[status='F' or (priority='1-URGENT' and .//qty>=50)]", output="exists")
    assert hit.exceptAll(mine).count() == 0 and mine.exceptAll(hit).count() == 0 and hit.count() > 0


def test_statistics(trees):
    s = build_stats(trees("order_tree"), 50)
    assert s.tag_stats.where("tag = 'line'").first().n == 6000
    assert s.guide.where("parent_tag = 'part'").count() == 3
    assert s.zone_map.agg(F.sum("n")).first()[0] == trees("order_tree").count()
