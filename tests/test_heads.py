import numpy as np
from conftest import same

from grovespan.functions.regions import validate_elements
from grovespan.kernel.sets import unsound, unsound_heads
from grovespan.sources.relational import Leaf, Rows, heads_and_shapes
from grovespan.workloads import registry

#: doc_id, start, end, level, parent_start (-1: none), reach: two documents.
SOUND = [(1, 0, 40, 1, -1, 4), (1, 5, 20, 2, 0, 8), (1, 9, 12, 3, 5, 11), (1, 13, 16, 3, 5, 15), (1, 21, 30, 2, 0, 22), (7, 0, 9, 1, -1, 2), (7, 3, 8, 2, 0, 4)]


def broken(row, **new):
    names = ("doc_id", "start", "end", "level", "parent_start", "reach")
    rows = [dict(zip(names, r)) for r in SOUND]
    rows[row] |= new
    return int(unsound([np.array([r[n] for r in rows]) for n in names]).sum())


def test_each_kind_of_unsound_head_is_told():
    assert broken(0) == 0
    for row, new in [(3, {"start": 9}), (3, {"start": 12}), (2, {"level": 4}), (4, {"parent_start": 5}), (4, {"parent_start": 1}), (1, {"end": 25}), (4, {"end": 41}), (1, {"reach": 10}), (2, {"reach": 12}), (4, {"parent_start": -1}), (5, {"parent_start": 0}), (6, {"end": 2})]:
        assert broken(row, **new), (row, new)


def test_the_trees_are_not_kept(spark, sf):
    registry._trees.clear()
    same(registry.queries()["validate_customer_elements"](spark, sf), registry.oracle_sql()["validate_customer_elements"])
    assert not registry._trees


def test_a_customer_that_stands_twice_is_counted_by_all_elements(spark, sf, tmp_path):
    for t in ("customer", "orders", "lineitem", "part", "supplier", "nation", "region"):
        df = spark.read.parquet(f"{sf}/{t}.parquet")
        (df.unionByName(df.where("c_custkey = 1")) if t == "customer" else df).coalesce(1).write.parquet(f"{tmp_path}/{t}.parquet")
    got = {r.tree: r.n for r in registry.queries()["validate_customer_elements"](spark, str(tmp_path)).collect()}
    want = registry.problems(registry.VALIDATED_CUSTOMERS, registry.load_tree)(spark, str(tmp_path)).collect()
    assert got == {r.tree: r.n for r in want} and got["customer_tree"] > 0


def test_shapes_hold_the_elements_of_a_row_once(spark):
    df = spark.createDataFrame([(k, "a", None if k % 2 else "b") for k in range(6)], "id long, x string, y string")
    heads, shapes = heads_and_shapes(Rows("r", df, ["id"], items=[Leaf("x", "x"), Leaf("y", "y", optional=True)], node_key="id"), "id")
    assert sorted(tuple(r) for r in heads.select("end", "reach").distinct().collect()) == [(3, 2), (5, 4)]
    assert sorted((r.start, r.end) for r in shapes.collect()) == [(0, 3), (0, 5), (1, 2), (1, 2), (3, 4)]
    assert validate_elements(shapes).count() == 0 and unsound_heads(heads).first().n == 0
    wrong = Rows("r", df, ["id"], items=[Leaf("x", "x")], node_key="id")
    assert unsound_heads(heads_and_shapes(wrong, "id % 3")[0]).first().n > 0
