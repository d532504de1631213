"""The trees that the tables hold, each as region-coded elements."""

from __future__ import annotations

from dataclasses import replace
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.regions import COLUMNS
from ..query.tree import Pred
from .markup import encode_markup
from .relational import ALL, Group, Leaf, Place, Rows, Wanted, encode_relational, encode_tested, heads_and_shapes, merge_documents

#: The order of an order's lines: line numbers repeat, whole rows do not.
LINE_ORDER = ["l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"]
#: A value of 1 to 1000 for each line.
LINE_VALUE = "(l_orderkey * 7919L + l_partkey * 104729L + l_suppkey * 1299709L + l_linenumber * 15485863L) % 1000 + 1"


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _lines(spark: SparkSession, sf_dir: str) -> Rows:
    lines = load(spark, sf_dir, "lineitem")
    part = load(spark, sf_dir, "part").select("p_partkey", "p_brand", "p_type", "p_size")
    supplier = load(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey")
    rank = F.row_number().over(Window.partitionBy("l_orderkey").orderBy(*LINE_ORDER))
    df = lines.withColumn("line_rank", rank)
    values_of = [("l_partkey", part, "p_partkey", ("p_brand", "p_type", "p_size")), ("l_suppkey", supplier, "s_suppkey", ("s_nationkey",))]
    items: list[Leaf | Group] = [
        Leaf("qty", "l_quantity", True), Leaf("flag", "l_returnflag"), Leaf("lstatus", "l_linestatus"), Leaf("disc", "l_discount", True), Leaf("v", LINE_VALUE, True),
        Group("part", [Leaf("brand", "p_brand"), Leaf("ptype", "p_type"), Leaf("size", "p_size", True)]), Group("supplier", [Leaf("snation", "s_nationkey", True)]),
    ]
    return Rows("line", df, ["l_orderkey", "line_rank"], ["l_orderkey"], ["line_rank"], items, node_key="concat_ws('-', l_orderkey, line_rank)", values_of=values_of)


ORDER_ITEMS: list[Leaf | Group] = [Leaf("status", "o_orderstatus"), Leaf("priority", "o_orderpriority"), Leaf("year", "year(o_orderdate)", True), Leaf("band", "cast(floor(o_totalprice / 50000) as bigint)", True)]


def order_tree(spark: SparkSession, sf_dir: str, mode: str = "inline", wanted: Wanted = ALL) -> DataFrame:
    root = Rows("order", load(spark, sf_dir, "orders"), ["o_orderkey"], items=ORDER_ITEMS, child=_lines(spark, sf_dir), node_key="o_orderkey")
    return encode_relational(root, "o_orderkey", mode, wanted)


def _customers(spark: SparkSession, sf_dir: str) -> Rows:
    orders = Rows("order", load(spark, sf_dir, "orders"), ["o_orderkey"], ["o_custkey"], ["o_orderkey"], ORDER_ITEMS, _lines(spark, sf_dir), "o_orderkey")
    return Rows("customer", load(spark, sf_dir, "customer"), ["c_custkey"], items=[Leaf("segment", "c_mktsegment"), Leaf("nation", "c_nationkey", True)], child=orders, node_key="c_custkey")


def customer_tree(spark: SparkSession, sf_dir: str, mode: str = "inline", wanted: Wanted = ALL) -> DataFrame:
    return encode_relational(_customers(spark, sf_dir), "c_custkey", mode, wanted)


def customers_tested(spark: SparkSession, sf_dir: str, tests: dict[tuple[str, str], Pred | None]) -> tuple[dict[tuple[str, str], Place], DataFrame]:
    """The rows of customer_tree with the tests that their elements pass, see encode_tested."""
    return encode_tested(_customers(spark, sf_dir), "c_custkey", tests)


def customer_heads(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """The codes of customer_tree as heads and shapes, see heads_and_shapes."""
    return heads_and_shapes(_customers(spark, sf_dir), "c_custkey")


def market_tree(spark: SparkSession, sf_dir: str, mode: str = "inline", wanted: Wanted = ALL) -> DataFrame:
    """One document of all customers, by region and nation."""
    nation, region = load(spark, sf_dir, "nation"), load(spark, sf_dir, "region")
    customer = load(spark, sf_dir, "customer").select(F.col("c_custkey").alias("doc_id"), "c_nationkey")
    groups = customer.join(nation, F.col("c_nationkey") == F.col("n_nationkey")).join(region, F.col("n_regionkey") == F.col("r_regionkey")).select("doc_id", F.col("r_name").alias("region"), F.col("n_name").alias("nationnode"))
    return merge_documents(customer_tree(spark, sf_dir, mode, wanted), "market", 0, groups, ("region", "nationnode"))


def market_tested(spark: SparkSession, sf_dir: str, tests: dict[tuple[str, str], Pred | None]) -> tuple[dict[tuple[str, str], Place], DataFrame]:
    """The rows of market_tree, (start, width, rows, bits_0 ...), with the tests that their elements pass; what stands above the customers takes no test of values."""
    groups = ("market", "region", "nationnode")
    above = {k: Place(-1 - groups.index(k[0]), 0, 0, 1 + groups.index(k[0]), 0, 0) for k, pred in tests.items() if k[0] in groups and pred is None}
    places, rows = customers_tested(spark, sf_dir, {k: pred for k, pred in tests.items() if k not in above})
    top = load_elements(spark, sf_dir, "market_tree", {"customer"}, tuple(COLUMNS))
    at = top.where("tag = 'customer'").select(F.col("node_key").cast("long").alias("_d"), F.col("start").alias("_at"))
    bits = [c for c in rows.columns if c.startswith("bits_")]
    moved = rows.join(at, F.col("doc_id") == F.col("_d")).select((F.col("start") + F.col("_at")).alias("start"), "width", "rows", *bits)
    number = reduce(lambda c, g: c.when(F.col("tag") == g, F.lit(-1 - groups.index(g))), groups[1:], F.when(F.col("tag") == groups[0], F.lit(-1)))
    one = top.where(F.col("tag").isin(*{k[0] for k in above})).select("start", (F.col("end") - F.col("start") + 1).alias("width"), number.alias("rows"), *[F.lit(1).cast("long").alias(c) for c in bits])
    return above | {k: replace(p, level=p.level + len(groups)) for k, p in places.items()}, moved.unionByName(one)


def page_tree(spark: SparkSession, sf_dir: str, mode: str = "inline") -> DataFrame:
    return encode_markup(load(spark, sf_dir, "pages"), with_text=mode == "node")


def encode_text(df: DataFrame, id_col: str, text_col: str, tag: str, items: list[Leaf | Group], sentences: bool = True, mode: str = "inline", words: bool = True) -> DataFrame:
    """Documents as lines (split at line ends), sentences (after . ! ?) and words (split at white space)."""
    lines = df.select(F.col(id_col).alias("lk"), F.posexplode(F.split(F.coalesce(text_col, F.lit("")), "\n")).alias("lp", "line"))
    below = None
    if words and sentences:
        sents = lines.select("lk", "lp", F.posexplode(F.split("line", r"(?<=[.!?])\s+")).alias("sp", "sentence")).where("sentence <> ''")
        ws = sents.select("lk", "lp", "sp", F.posexplode(F.split("sentence", r"\s+")).alias("wp", "word")).where("word <> ''")
        below = Rows("sentence", sents, ["lk", "lp", "sp"], ["lk", "lp"], ["sp"], child=Rows("word", ws, ["lk", "lp", "sp", "wp"], ["lk", "lp", "sp"], ["wp"], value="word", node_key="concat_ws('-', lk, lp, sp, wp)"), node_key="concat_ws('-', lk, lp, sp)")
    elif words:
        ws = lines.select("lk", "lp", F.posexplode(F.split("line", r"\s+")).alias("wp", "word")).where("word <> ''")
        below = Rows("word", ws, ["lk", "lp", "wp"], ["lk", "lp"], ["wp"], value="word", node_key="concat_ws('-', lk, lp, wp)")
    line = Rows("line", lines, ["lk", "lp"], ["lk"], ["lp"], child=below, value=None if words else "line", node_key="concat_ws('-', lk, lp)")
    return encode_relational(Rows(tag, df, [id_col], items=items, child=line, node_key=id_col), id_col, mode)


def doc_tree(spark: SparkSession, sf_dir: str, mode: str = "inline", words: bool = True) -> DataFrame:
    labels = load(spark, sf_dir, "labels").select(F.col("doc_id").alias("l_doc"), "quality", "toxic")
    docs = load(spark, sf_dir, "documents").join(labels, F.col("doc_id") == F.col("l_doc"), "left")
    items: list[Leaf | Group] = [Leaf("lang", "lang"), Leaf("source", "source"), Leaf("quality", "quality", True, True), Leaf("toxic", "toxic", True, True)]
    return encode_text(docs, "doc_id", "text", "document", items, mode=mode, words=words)


def bench_tree(spark: SparkSession, sf_dir: str, mode: str = "inline") -> DataFrame:
    return encode_text(load(spark, sf_dir, "benchmark"), "item_id", "text", "item", [], sentences=False, mode=mode)


def encode_turns(df: DataFrame, mode: str = "inline") -> DataFrame:
    """Rows (conv_id, turn, role, text) -> conversation{turn{role, tno, line}}."""
    convs = df.select("conv_id").where("conv_id IS NOT NULL").distinct()
    turns = df.select(F.col("conv_id").alias("tc"), F.col("turn").alias("tno"), "role", F.coalesce("text", F.lit("")).alias("text"))
    lines = turns.select(F.col("tc").alias("lc"), F.col("tno").alias("lt"), F.posexplode(F.split("text", "\n")).alias("lp", "line"))
    turn = Rows("turn", turns, ["tc", "tno"], ["tc"], ["tno"], [Leaf("role", "role"), Leaf("tno", "tno", True)], Rows("line", lines, ["lc", "lt", "lp"], ["lc", "lt"], ["lp"], value="line", node_key="concat_ws('-', lc, lt, lp)"), "concat_ws('-', tc, tno)")
    return encode_relational(Rows("conversation", convs, ["conv_id"], child=turn, node_key="conv_id"), "conv_id", mode)


def conv_tree(spark: SparkSession, sf_dir: str, mode: str = "inline") -> DataFrame:
    return encode_turns(load(spark, sf_dir, "conversations"), mode)


def parse_props(df: DataFrame) -> DataFrame:
    """Events with the number k of their JSON properties."""
    return df.withColumn("k", F.from_json("props", "k INT")["k"])


#: A user's day as one exact number.
VISIT_ID = "user_id * 100000 + datediff(to_date(ts), date'1970-01-01')"


def encode_visits(events: DataFrame, mode: str = "inline") -> DataFrame:
    """Events -> visit{event{type, val, k}}, a visit for each user and day."""
    marked = parse_props(events).withColumn("visit_id", F.expr(VISIT_ID))
    visits = marked.select("visit_id").distinct()
    event = Rows("event", marked.withColumnRenamed("visit_id", "ev_visit"), ["event_id"], ["ev_visit"], ["ts", "event_id"], [Leaf("type", "event_type"), Leaf("val", "value", True), Leaf("k", "k", True)], node_key="event_id")
    return encode_relational(Rows("visit", visits, ["visit_id"], child=event, node_key="visit_id"), "visit_id", mode)


def visit_tree(spark: SparkSession, sf_dir: str, mode: str = "inline") -> DataFrame:
    return encode_visits(load(spark, sf_dir, "events"), mode)


def embedding_tree(spark: SparkSession, sf_dir: str, mode: str = "inline") -> DataFrame:
    """vector{label, dim}: an array column as a list of leaves."""
    vecs = load(spark, sf_dir, "embeddings")
    dims = vecs.select(F.col("vec_id").alias("dv"), F.posexplode("embedding").alias("dp", "x"))
    return encode_relational(Rows("vector", vecs, ["vec_id"], items=[Leaf("label", "label", True)], child=Rows("dim", dims, ["dv", "dp"], ["dv"], ["dp"], value="x", numeric=True), node_key="vec_id"), "vec_id", mode)


TREES = {
    "order_tree": order_tree, "customer_tree": customer_tree, "market_tree": market_tree, "page_tree": page_tree, "doc_tree": doc_tree,
    "bench_tree": bench_tree, "conv_tree": conv_tree, "visit_tree": visit_tree, "embedding_tree": embedding_tree,
}


def load_tree(spark: SparkSession, sf_dir: str, tree: str, value_mode: str = "inline") -> DataFrame:
    return TREES[tree](spark, sf_dir, value_mode)


def load_elements(spark: SparkSession, sf_dir: str, tree: str, tags: set[str] | None = None, columns: tuple[str, ...] = ("doc_id", "start", "end", "level", "tag", "value", "num_value")) -> DataFrame:
    """The elements of some tags, some columns of them, made for one query and not kept: order_tree, customer_tree and (with all columns) market_tree."""
    return {"order_tree": order_tree, "customer_tree": customer_tree, "market_tree": market_tree}[tree](spark, sf_dir, wanted=Wanted(None if tags is None else frozenset(tags), columns))
