import pytest

from grovespan.api import match
from grovespan.kernel.sets import split_differences, tests_of as wanted, twig_counts
from grovespan.query.parser import parse_twig
from grovespan.sources.trees import customers_tested
from grovespan.workloads import registry

TEXTS = [registry.NESTED, "//customer[nation<=12][.//order[.//qty>=45 or .//v<=20]]//line[part/size<=9 or (flag='R' and disc<=0.03)]", "/customer/line", "/order", "//customer/order[status='F']/line"]


def test_set_form_counts_the_twigs_that_plans_find(spark, sf, trees):
    cells = {("", ""): [parse_twig(t) for t in TEXTS]}
    got = {r.query_no: r.n_out for r in twig_counts(*customers_tested(spark, sf, wanted(cells["", ""])), cells).collect()}
    assert got == {k: match(trees("customer_tree"), t, how="path").count() for k, t in enumerate(TEXTS)}
    assert got[0] and got[1] and got[4]


def test_differences_of_whole_and_parts_are_told(spark, sf, trees):
    q = parse_twig(registry.NESTED)
    parts = q.decompose()
    n = match(trees("customer_tree"), q, how="path").count()
    of = lambda a, b: tuple(split_differences(*customers_tested(spark, sf, wanted([q, *parts])), a, b).first())
    assert of(q, parts) == (0, 0)
    fewer = [of(q, parts[:k] + parts[k + 1 :]) for k in range(len(parts))]
    assert any(a for a, _ in fewer) and all(0 <= a <= n and b == 0 for a, b in fewer)
    wider = parse_twig(registry.NESTED.replace("qty>=50", "qty>=1"))
    some = wider.decompose()
    left, right = tuple(split_differences(*customers_tested(spark, sf, wanted([q, *some])), q, some).first())
    assert left == 0 and right == match(trees("customer_tree"), wider, how="path").count() - n > 0


def test_a_tag_that_no_row_has_is_refused(spark, sf):
    with pytest.raises(ValueError, match="no rows have"):
        customers_tested(spark, sf, {("nothing", "None"): None})


@pytest.mark.parametrize("name", ["holistic_minus_split", "table1_cardinality"])
def test_elements_are_neither_kept_nor_made_rows(spark, sf, name):
    """The tree is not written to memory or disk, and no element has a row of its own before documents are dealt out."""
    plan = registry.queries()[name](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert "InMemoryRelation" not in plan and plan.count("MapInArrow") == 1
    assert "Generate" not in plan[plan.index("MapInArrow") :]
