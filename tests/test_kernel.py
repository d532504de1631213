import random

import pyarrow as pa

from grovespan.kernel import engine
from grovespan.kernel.engine import kernel_experiment
from grovespan.kernel.holistic import PRIORITIES, IndexRun, MergeRun, naive_match, wrong_skip
from grovespan.kernel.lists import INF, Cursor, ElementList, PageMeter
from grovespan.query.parser import parse_twig
from grovespan.query.tree import AllOf, AnyOf, Step, Twig, gate, simplify
from grovespan.workloads.registry import NESTED

LISTS = {
    "a": [(1, 6), (7, 8), (11, 12), (15, 16), (20, 31), (21, 30), (33, 40)],
    "b": [(2, 3), (9, 10), (22, 23)],
    "c": [(13, 14), (17, 18), (34, 35)],
    "d": [(24, 25), (36, 37)],
}


def interval_fixture():
    every = [x for v in LISTS.values() for x in v]
    level = lambda x: 2 + sum(y[0] < x[0] and x[1] < y[1] for y in every)
    return {n: ElementList([(s, e, level((s, e))) for s, e in v], block=2) for n, v in LISTS.items()}


def test_interval_fixture_and_its_trace():
    q, lists = parse_twig("//a[.//b or .//c]//d"), interval_fixture()
    want = {(20, 24), (21, 24), (33, 36)}
    merge = MergeRun(q, lists, keep_trace=True).run()
    assert merge.twigs == want
    # The a-cursor moves to the fifth element at once; b and c are consumed as far as the query needs them, then a is handled.
    assert merge.trace[:5] == ["b", "b", "c", "c", "a"]
    assert IndexRun(q, lists).run().twigs == want
    assert not wrong_skip(q, lists) >= want  # skipping by the latest of all children loses answers


def test_cursor_seeks_move_forward_and_include_the_place():
    c = Cursor(interval_fixture()["a"], "a", PageMeter())
    assert c.seek_ancestor(24) and c.start == 20
    assert not c.seek_ancestor(22) and c.start == 20
    assert not c.seek_after(19) and c.start == 20
    assert c.seek_after(20) and c.start == 21
    assert c.seek_ancestor(32) and c.start == 33
    assert c.seek_after(INF) and c.done and c.start == INF


class Counting(list):
    """A list that counts what is looked at in it."""

    looks = 0

    def __getitem__(self, k):
        Counting.looks += 1
        return super().__getitem__(k)


def test_seeks_cost_what_they_inspect():
    rng = random.Random(5)
    for n in (1, 3, 4, 5, 16, 17, 300, 5000):
        marks = sorted(rng.sample(range(4 * n), 2 * n))
        rows = [(a, b, 1) for a, b in zip(marks[::2], marks[1::2])] if n % 2 else [(marks[k], marks[-1 - k], k + 1) for k in range(n)]
        elements = ElementList(rows)
        for levels in (elements.starts, elements.ends):
            levels[:] = [Counting(x) for x in levels]
        Counting.looks = 0
        c = Cursor(elements, "x", PageMeter())
        moves = scans = 0
        while not c.done:
            kind, x = rng.choice(["ancestor", "after", "next"]), (c.start + rng.choice([0, 1, 5, n])) if rng.random() < 0.9 else c.end
            want = next((k for k in range(c.at, n) if (rows[k][1] >= x if kind == "ancestor" else rows[k][0] > x)), n) if kind != "next" else c.at + 1
            scans += kind == "next" and c.at + 1 < n
            {"ancestor": c.seek_ancestor, "after": c.seek_after}[kind](x) if kind != "next" else c.advance()
            moves += 1
            assert c.at == want
        assert c.scanned == 1 + Counting.looks + scans
    # A seek over 5,000 elements inspects a few entries on each of the levels.
    c = Cursor(ElementList([(k, 20_000 - k, k) for k in range(5000)]), "x", PageMeter())
    assert c.seek_after(4321) and c.at == 4322 and c.scanned < 60


def test_page_meter_counts_reads_beyond_its_buffer():
    m = PageMeter(page_rows=2, buffer_pages=1)
    for p in (0, 1, 2, 0):
        m.touch("x", p)
    assert m.reads == 3
    for _ in range(3):
        m.write("out")
    assert m.writes == 2


def random_tree(rng, n):
    clock, out = [0], []

    def node(depth, budget):
        start = clock[0]
        clock[0] += 1
        used, tag = 1, rng.choice("xyz")
        while used < budget and rng.random() < 0.75 and depth < 6:
            used += node(depth + 1, budget - used)
        out.append((start, clock[0], depth, tag))
        clock[0] += 1
        return used

    node(1, n)
    return out


def random_query(rng):
    def grow(depth):
        subs = [grow(depth + 1) for _ in range(rng.choice([0, 1, 1, 2, 3]) if depth < 3 else 0)]
        kids = subs
        if len(subs) >= 2 and rng.random() < 0.7:
            kids = [AnyOf((AllOf(tuple(subs[:2])), *subs[2:]))] if len(subs) == 3 and rng.random() < 0.4 else [*subs[: len(subs) - 2], AnyOf(tuple(subs[-2:]))]
        return Step(rng.choice("xyz"), rng.choice(["/", "//"]) if depth else "//", None, tuple(kids))

    return Twig(simplify(grow(0)))


def test_all_kernels_agree_with_the_definition():
    for seed in range(2500):
        rng = random.Random(seed)
        elements, q = random_tree(rng, rng.randint(2, 14)), random_query(rng)
        if len(q.steps) > 7:
            continue
        rows = {s.name: [(a, b, lv) for a, b, lv, t in elements if t == s.tag] for s in q.steps}
        want = naive_match(q, rows)
        lists = {n: ElementList(x, block=2) for n, x in rows.items()}
        merge = MergeRun(q, lists).run()
        runs = [merge, *(IndexRun(q, lists, priority=p, seed=seed).run() for p in PRIORITIES)]
        size = sum(map(len, rows.values()))
        for r in runs:
            assert r.twigs == want, (seed, str(q))
            if not any(s.axis == "/" for s in q.steps):
                assert r.paths == r.paths_used  # no useless paths where all edges are descendant
        assert sum(merge.scanned.values()) <= size
        parts = set()
        for p in q.decompose():
            r = MergeRun(p, {s.name: ElementList(rows[s.name]) for s in p.steps}).run()
            order = [s.name for s in p.output_steps()]
            parts |= {tuple(t[order.index(s.name)] for s in q.output_steps()) for t in r.twigs}
        assert parts == want


def test_pages_are_bounded_by_input_and_output():
    """With descendant edges only, the merge run reads each page of its lists once and writes no more than the paths it uses."""
    for seed in range(400):
        rng = random.Random(seed)
        elements, q = random_tree(rng, 60), random_query(rng)
        if any(s.axis == "/" for s in q.steps):
            continue
        rows = {s.name: [(a, b, lv) for a, b, lv, t in elements if t == s.tag] for s in q.steps}
        r = MergeRun(q, {n: ElementList(x) for n, x in rows.items()}, page_rows=4).run()
        lists = sum(-(-len(x) // 4) for x in rows.values())
        assert r.pages_read <= lists and r.paths == r.paths_used
        assert r.pages_written <= -(-r.paths // 4) + len(q.leaf_outputs())


def test_what_ends_before_the_gate_never_satisfies_the_block():
    for seed in range(300):
        rng = random.Random(seed)
        lists = {n: sorted(rng.sample(range(1, 200), 5)) for n in "pqr"}
        p, q, r = (Step(n, name=n) for n in "pqr")
        block = AnyOf((p, AllOf((q, r))))
        at = {n: rng.randint(0, 4) for n in "pqr"}
        key = lists[gate(block, lambda s: lists[s.name][at[s.name]]).name]
        threshold = key[at[gate(block, lambda s: lists[s.name][at[s.name]]).name]]
        start, end = 0, threshold - 1
        later = {n: any(start < x < end for x in lists[n][at[n] :]) for n in "pqr"}
        assert not (later["p"] or (later["q"] and later["r"]))


def test_blocks_of_documents_give_the_twigs_of_each(trees):
    """Without counters a run takes documents together, by useful elements: the same numbers of twigs as one by one, recursive tags, child edges and both methods included."""
    for tree, texts in (("page_tree", ["//b[.//b or .//a]//p", "//p[b[p[b]] or br]//p", "//p/b"]), ("customer_tree", [NESTED, "//customer[segment='BUILDING']/order[status='F' or line/qty<=5]/line[v<=100]"])):
        cells = {("all", "of"): [parse_twig(t) for t in texts]}
        whole, few = (kernel_experiment(trees(tree), cells, ("holistic_merge", "holistic_index"), counters=c) for c in (True, False))
        found = [sorted((r.query_no, r.method, r.n_out) for r in df.collect()) for df in (whole, few)]
        assert found[0] == found[1] and all(n for *_, n in found[0])


def test_blocks_hold_whole_documents(monkeypatch):
    monkeypatch.setattr(engine, "BLOCK_ROWS", 5)
    docs = [1] * 3 + [2] * 14 + [3] + [4] * 2
    batches = [pa.RecordBatch.from_arrays([pa.array(docs[k : k + 4]), pa.array(range(k, min(k + 4, 20)))], names=["doc_id", "n"]) for k in range(0, 20, 4)]
    blocks = [[c.tolist() for c in b] for b in engine._blocks(iter(batches))]
    assert [x for b in blocks for x in b[1]] == list(range(20)) and len(blocks) > 1
    assert all(not {*a[0]} & {*b[0]} for a, b in zip(blocks, blocks[1:]))


def test_elements_of_some_tags_have_the_codes_of_the_whole_tree(spark, sf, trees):
    from grovespan.sources.trees import load_elements

    columns = ("doc_id", "start", "end", "level", "parent_start", "tag", "value", "num_value")
    for tree in ("order_tree", "customer_tree"):
        whole = trees(tree).where("tag IN ('order', 'qty', 'size', 'snation')").select(*columns)
        some = load_elements(spark, sf, tree, {"order", "qty", "size", "snation"}, columns)
        assert some.columns == list(columns) and whole.exceptAll(some).isEmpty() and some.exceptAll(whole).isEmpty()


def test_totals_of_shapes_are_those_of_all_documents(spark, sf, trees):
    """Documents of one shape are run once by a task; what is counted is that of each."""
    from grovespan.kernel.engine import kernel_counters, kernel_totals
    from grovespan.query.generator import or_chain

    e, q = trees("order_tree"), or_chain(2)
    names = ["elements_scanned", "pages_read", "paths", "paths_used"]
    found = {r.run: [r[n] for n in names] for r in kernel_totals(e, [(q, "merge"), (q.decompose()[0], "merge")]).collect()}
    for k, p in enumerate((q, q.decompose()[0])):
        rows = kernel_counters(e, p, "merge").select(*names).collect()
        assert found[k] == [sum(r[n] for r in rows) for n in names] and found[k][0]
