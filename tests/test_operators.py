from pyspark.sql import functions as F

from grovespan.operators import ops
from grovespan.plans.enumerate import join_descendant, validate_paths
from grovespan.query.parser import parse_twig


def sides(e, p, c):
    a = e.where(F.col("tag") == p).select("doc_id", F.col("start").alias("p_start"), F.col("end").alias("p_end"))
    b = e.where(F.col("tag") == c).select(F.col("doc_id").alias("c_doc"), F.col("start").alias("c_start"), F.col("parent_start").alias("c_up"), F.col("anc").alias("c_anc"))
    return a, b


def test_descendant_joins_agree(trees):
    a, b = sides(trees("page_tree"), "b", "p")
    counts = {how: join_descendant(a, b, how, 8).count() for how in ("path", "range", "bucket")}
    assert set(counts.values()) == {588} and ops.nested_loop(a, b).count() == 588


def test_semi_anti_and_optional_joins(trees):
    e = trees("order_tree")
    a, b = sides(e, "order", "line")
    with_lines = ops.exists_under(a, b, "/").count()
    assert with_lines == ops.exists_under(a, b, "//").count() == b.select("c_doc").distinct().count()
    docs = e.where("tag = 'order'").select("doc_id")
    assert ops.not_matching(docs, b.select(F.col("c_doc").alias("doc_id"))).count() == docs.count() - with_lines
    m = a.select("doc_id", F.col("p_start").alias("order_start"), F.col("p_end").alias("order_end"))
    assert ops.with_optional(m, b, "order").count() == 6000 + docs.count() - with_lines


def test_nearest_ancestor_is_the_innermost(trees):
    a, b = sides(trees("page_tree"), "b", "p")
    near = ops.nearest_ancestor(a, b)
    best = {(r.c_doc, r.c_start): max(s for s in r.c_anc) for r in near.where("p_start IS NOT NULL").collect()}
    rows = {(r.c_doc, r.c_start): r.p_start for r in near.collect()}
    starts = {(r.doc_id, r.p_start) for r in a.collect()}
    assert len(rows) == b.count() and all((d, rows[d, s]) in starts and rows[d, s] <= best[d, s] for d, s in best)


def test_hint_broadcast_counts_first(spark):
    big = spark.range(50)
    assert "BroadcastHash" in spark.range(5).join(ops.hint_broadcast(big, 100), "id")._jdf.queryExecution().executedPlan().toString()
    assert "ResolvedHint" not in ops.hint_broadcast(big, 10)._jdf.queryExecution().logical().toString()


def test_reports_filter_paths(trees):
    from grovespan.kernel.engine import kernel_reports
    from grovespan.plans.enumerate import paths
    from grovespan.plans.sweep import sweep

    q = parse_twig("//p[b[p[b]] or br]//p")
    e = trees("page_tree")
    relaxed = parse_twig("//p[.//b[.//p[.//b]] or .//br]//p")
    found = paths(sweep(e, relaxed), relaxed.output_paths()[0])
    assert found.count() == 588
    assert validate_paths(found, kernel_reports(e, q), relaxed.root).count() == 464


def test_aggregates_and_windows(trees):
    e = trees("order_tree")
    lines = e.where("tag = 'line'").select("doc_id", "start")
    assert ops.count_docs(lines).first()[0] == lines.select("doc_id").distinct().count()
    assert abs(ops.count_docs(lines, 0.05).first()[0] - ops.count_docs(lines).first()[0]) < 200
    per_doc = ops.count_matches(lines, ["doc_id"])
    ranked = ops.rank_docs(per_doc.withColumn("g", F.col("doc_id") % 4), ["g"])
    assert ranked.where("rank = 1").count() >= 4
    assert ops.first_k(lines, 2).groupBy("doc_id").count().agg(F.max("count")).first()[0] == 2
    assert ops.rank_siblings(e).where("tag = 'line'").agg(F.min("sibling")).first()[0] == 5
    assert ops.running_end(e).where("parent_start IS NULL AND open_end > start").count() == 0
    assert ops.next_start(e, F.col("tag") == "line").where("tag = 'order' AND nx IS NOT NULL").select("nx").distinct().count() == 1
    bits = ops.truth_bits(e, parse_twig("//order[status='F' or .//qty>=50]"), "order")
    assert bits.where("holds").count() == 576 and ops.truth_maps(bits).first().bits.keys() == {"status", "qty"}
    g = lines.withColumn("a", F.col("doc_id") % 2).withColumn("b", F.col("doc_id") % 3)
    assert ops.cube_matches(g, ["a", "b"]).count() == 12 and ops.grouping_sets(g, [["a"], ["b"]], ["a", "b"]).count() == 5
    assert ops.pivot_metric(g.groupBy("a", "b").count(), "a", "b", "count", [0, 1, 2]).count() == 2
    assert ops.list_sizes(e, [0.5]).count() == 17
    assert ops.offsets(lines.withColumn("w", F.lit(2)), ["doc_id"], ["start"], "w").agg(F.min("offset")).first()[0] == 0


def test_sets(spark):
    a, b = spark.range(4).withColumnRenamed("id", "doc_id"), spark.range(2, 6).withColumnRenamed("id", "doc_id")
    assert ops.docs_both(a, b).count() == 2 and ops.docs_only(a, b).count() == 2 and ops.union_results([a, b]).count() == 6
    assert [r.doc_id for r in ops.in_doc_order(a.withColumn("start", F.lit(1))).collect()] == [0, 1, 2, 3]


def test_xml_reader(spark, tmp_path):
    from grovespan.sources.markup import read_markup, read_xml

    file = tmp_path / "a.xml"
    file.write_text("<r><row><k>1</k></row><row><k>2</k></row></r>")
    assert sorted(r.k for r in read_xml(spark, str(file), "row").collect()) == [1, 2]
    assert read_markup(spark, [str(file), str(file)]).where("tag = 'k'").count() == 4
