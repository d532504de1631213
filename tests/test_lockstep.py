import random

import numpy as np
import pytest
from test_kernel import random_query, random_tree

from grovespan.kernel import engine
from grovespan.kernel.engine import Block, kernel_experiment
from grovespan.kernel.lists import INF, Cursor, ElementList, PageMeter
from grovespan.kernel.lockstep import seek_costs
from grovespan.query.parser import parse_twig
from grovespan.workloads.registry import NESTED


def documents(rng, recursive):
    """Random documents; unless recursive, no element lies in another of its tag."""
    found = []
    for _ in range(12):
        kept = []
        for e in sorted(random_tree(rng, rng.choice((1, 5, 40, 90)))):
            if recursive or not any(x[3] == e[3] and e[0] < x[1] for x in kept):
                kept.append(e)
        found.append(kept)
    return found


def block_of(docs, q, page_rows):
    tags = {s.tag: t for t, s in enumerate(q.steps)}
    rows = [(k, a, b, lv, tags[t], 1) for k, d in enumerate(docs) for a, b, lv, t in sorted(d) if t in tags]
    return Block([np.array(c) for c in zip(*rows)], {(s.tag, str(s.pred)): (tags[s.tag], 0, 0) for s in q.steps}, page_rows) if rows else None


def one_by_one(block, q, kind, page_rows, buffer_pages):
    total = np.zeros(3, np.int64)
    for k in range(block.n):
        lists = block.document(k)
        r = engine._run(q, {s.name: lists[s.tag, str(s.pred)] for s in q.steps}, kind, page_rows, buffer_pages, "min_cardinality", None, 0)
        total += (sum(r.scanned.values()), r.pages_read, len(r.twigs))
    return total.tolist()


@pytest.mark.parametrize("recursive, page_rows, buffer_pages", [(False, 200, 64), (False, 6, 4), (True, 200, 64)])
def test_runs_together_count_and_find_what_single_runs_do(recursive, page_rows, buffer_pages):
    """Random documents and queries, both methods; also lists of more than a page, more pages than the buffer, and nested tags."""
    twigs = 0
    for seed in range(150):
        rng = random.Random(seed)
        q, docs = random_query(rng), documents(rng, recursive)
        block = block_of(docs, q, page_rows)
        if block is None:
            continue
        for kind in ("merge", "index"):
            got = engine._together(block, [(q, kind)], page_rows, buffer_pages)[0].tolist()
            assert got == one_by_one(block, q, kind, page_rows, buffer_pages), (seed, kind, str(q))
            twigs += got[2]
    assert twigs


def test_documents_are_taken_together(monkeypatch):
    """Not one run for each document, which at size took most of the time."""
    rng = random.Random(3)
    q = parse_twig("//x[y or .//z]//y")
    block = block_of(documents(rng, False), q, 200)

    def never(*_):
        raise AssertionError("a document was run by itself")

    want = [one_by_one(block, q, kind, 200, 64) for kind in ("merge", "index")]
    monkeypatch.setattr(engine, "_run", never)
    assert engine._together(block, [(q, "merge"), (q, "index")], 200, 64).tolist() == want


def test_costs_of_seeks_are_those_of_the_cursor():
    rng = random.Random(1)
    entries, seen, levels = seek_costs(90)
    for _ in range(400):
        n = rng.randint(1, 90)
        starts = sorted(rng.sample(range(1, 300), n))
        c = Cursor(ElementList([(s, s, 1) for s in starts]), "x", PageMeter(200, 64))
        c.at = rng.randrange(n)
        c._land()
        a, before, least = c.at, c.scanned, rng.randint(c.start, 300)
        if not c.seek_after(least):
            continue
        r = n if c.start == INF else c.at
        assert entries[int(r == n), a, r] == c.scanned - before
        assert seen[int(r == n), a, r] | 1 == sum(1 << k for k in range(levels) if any(p[0][2] == k for p in c.meter._held))


def test_experiments_without_times_are_those_with(trees):
    """Equal runs are made once and documents taken together; recursive tags are run one by one as ever."""
    for tree, texts in (("page_tree", ["//b[.//b or .//a]//p", "//p[b[p[b]] or br]//p"]), ("customer_tree", [NESTED, "//customer[segment='BUILDING']/order[status='F' or line/qty<=5]/line[v<=100]"])):
        cells = {("all", "of"): [parse_twig(t) for t in texts]}
        timed, joint = (kernel_experiment(trees(tree), cells, timed=t) for t in (True, False))
        assert joint.columns == [c for c in timed.columns if c != "cpu_us"]
        rows = [sorted(df.select(*joint.columns).collect()) for df in (timed, joint)]
        assert rows[0] == rows[1] and len(rows[0]) == 8 and all(r.n_out for r in rows[0])


def test_rows_of_the_tree_give_what_its_elements_do(spark, sf, trees):
    """The experiments take rows with a bit for each test, so that no element has a row of its own."""
    from grovespan.kernel.sets import tests_of
    from grovespan.sources.trees import customers_tested
    from grovespan.workloads.registry import queries_of

    cells = {("QS3", c): queries_of(3, c, 2) for c in ("s01", "vary")}
    places, rows = customers_tested(spark, sf, tests_of([q for qs in cells.values() for q in qs]))
    found = [sorted(kernel_experiment(e, cells, timed=False, places=p).collect()) for e, p in ((trees("customer_tree"), None), (rows, places))]
    assert found[0] == found[1] and len(found[0]) == 16 and all(r.n_out for r in found[0] if r.method.startswith("holistic"))
