"""Queries over blocks of documents in set form: all elements of a step are settled at once, as arrays.

For trees in which each tag stands in one place: elements of a tag do not nest then, so an element has
one element of another tag around it at most, found by one search.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import partial, reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..query.tree import CHILD, AllOf, Node, Pred, Step, Twig
from ..sources.relational import Place
from .engine import _blocks
from .holistic import IndexRun, MergeRun
from .lists import ArrayList

Key = tuple[str, str]


def key_of(s: Step) -> Key:
    return s.tag, str(s.pred)


def tests_of(queries: list[Twig]) -> dict[Key, Pred | None]:
    return {key_of(s): s.pred for q in queries for s in q.steps}


class Sets:
    """The elements of a block of documents by tag and test."""

    def __init__(self, cols: list[np.ndarray], places: dict[Key, Place]):
        doc, start, width, rows, *bits = cols
        new = np.concatenate([[True], doc[1:] != doc[:-1]])
        ends = np.maximum.reduceat(start + width, np.flatnonzero(new))
        # The documents lie one behind the other.
        start = start + np.concatenate([[0], np.cumsum(ends)[:-1]])[np.cumsum(new) - 1]
        self.span = int(ends.sum()) + 1
        self.places = places
        self.of: dict[Key, tuple[np.ndarray, np.ndarray]] = {}
        for key, p in places.items():
            own = np.flatnonzero((rows == p.rows) & (bits[p.column] >> p.bit & 1 == 1))
            first = start[own] + p.after
            self.of[key] = first, first + (p.width or width[own]) - 1
        self._around: dict[tuple[Key, Key], np.ndarray] = {}

    def around(self, outer: Key, inner: Key) -> np.ndarray:
        """For each inner element the number of the outer one that contains it, or -1."""
        if (outer, inner) not in self._around:
            (start, end), at = self.of[outer], self.of[inner][0]
            n = np.searchsorted(start, at) - 1
            self._around[outer, inner] = np.where((n >= 0) & (np.append(end, -1)[n] > at), n, -1)
        return self._around[outer, inner]

    def settle(self, q: Twig) -> dict[str, np.ndarray]:
        """For each step which of its elements head a match."""
        kept: dict[str, np.ndarray] = {}

        def has(up: Key, n: Node) -> np.ndarray:
            if isinstance(n, Step):
                hit = np.zeros(len(self.of[up][0]) + 1, bool)
                if n.axis != CHILD or self.places[key_of(n)].level == self.places[up].level + 1:
                    hit[self.around(up, key_of(n))[kept[n.name]]] = True
                return hit[:-1]
            return reduce(np.logical_and if isinstance(n, AllOf) else np.logical_or, (has(up, c) for c in n.children))

        for s in reversed(q.steps):
            up = key_of(s)
            kept[s.name] = reduce(np.logical_and, (has(up, n) for n in s.children), np.ones(len(self.of[up][0]), bool))
        if q.root.axis == CHILD and self.places[key_of(q.root)].level != 1:
            kept[q.root.name] = np.zeros_like(kept[q.root.name])
        return kept

    def count(self, q: Twig) -> int:
        """How many output twigs there are."""
        kept = self.settle(q)
        n: dict[str, np.ndarray] = {}
        for s in reversed(q.output_steps()):
            n[s.name] = kept[s.name].astype(np.int64)
            for c in q.output_children(s):
                inside = np.zeros(len(n[s.name]) + 1, np.int64)
                own = np.flatnonzero(n[c.name])
                np.add.at(inside, self.around(key_of(s), key_of(c))[own], n[c.name][own])
                n[s.name] = n[s.name] * inside[:-1]
        return int(n[q.root.name].sum())

    def twigs(self, q: Twig, names: list[str]) -> np.ndarray:
        """The starts of the named steps' elements, a row for each way to pick one for each: the root and named steps below named ones."""
        kept = self.settle(q)
        steps = [s for s in q.steps if s.name in names]
        at = {steps[0].name: np.flatnonzero(kept[steps[0].name])}
        for s in steps[1:]:
            up = q.step_parent(s)
            around = self.around(key_of(up), key_of(s))
            inner = np.flatnonzero(kept[s.name] & (around >= 0))
            first, last = (np.searchsorted(around[inner], at[up.name], side) for side in ("left", "right"))
            n = last - first
            at = {k: np.repeat(v, n) for k, v in at.items()}
            at[s.name] = inner[np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n) + np.repeat(first, n)]
        return np.stack([self.of[key_of(q.by_name(k))][0][at[k]] for k in names], 1)

    def only(self, a: np.ndarray, b: np.ndarray) -> tuple[int, int]:
        """How many rows of a are left over by the distinct ones of b, and of those by a."""
        rows = np.concatenate([a, b])
        code = np.zeros(len(rows), np.int64)
        for column in rows.T:
            code = np.unique(code, return_inverse=True)[1] * self.span + column
        left, right = code[: len(a)], np.unique(code[len(a) :])
        both = len(np.intersect1d(left, right))
        return len(left) - both, len(right) - both


def _dealt(rows: DataFrame) -> DataFrame:
    return rows.repartition("doc_id").sortWithinPartitions("doc_id", "start")


def twig_counts(places: dict[Key, Place], rows: DataFrame, cells: dict[tuple[str, str], list[Twig]]) -> DataFrame:
    """(query_set, selectivity, query_no, n_out): the output twigs of each query, in one pass over what encode_tested makes."""
    runs = [(*cell, k, q) for cell, qs in cells.items() for k, q in enumerate(qs)]

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums = [0] * len(runs)
        for cols in _blocks(batches):
            block = Sets(cols, places)
            sums = [n + block.count(q) for n, (*_, q) in zip(sums, runs)]
        cols = [*zip(*(run[:3] for run in runs)), sums]
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.string(), pa.string(), pa.int32(), pa.int64()))], names=["query_set", "selectivity", "query_no", "n_out"])

    made = _dealt(rows).mapInArrow(work, "query_set string, selectivity string, query_no int, n_out long")
    return made.groupBy("query_set", "selectivity", "query_no").agg(F.sum("n_out").alias("n_out"))


def split_differences(places: dict[Key, Place], rows: DataFrame, q: Twig, parts: list[Twig]) -> DataFrame:
    """(whole, split): how many output twigs only the query itself finds, and how many only its parts, each run on its own."""
    names = [s.name for s in q.output_steps()]

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        left = right = 0
        for cols in _blocks(batches):
            block = Sets(cols, places)
            a, b = block.only(block.twigs(q, names), np.concatenate([block.twigs(p, names) for p in parts]))
            left, right = left + a, right + b
        yield pa.RecordBatch.from_arrays([pa.array([left]), pa.array([right])], names=["whole", "split"])

    made = _dealt(rows).mapInArrow(work, "whole long, split long")
    return made.agg(*[F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in ("whole", "split")])


def document_pages(places: dict[Key, Place], rows: DataFrame, q: Twig, methods: tuple[str, ...], buffers: tuple[int, ...], page_rows: int = 200) -> DataFrame:
    """(pages_read, elements_scanned, method, buffer_pages) of cursor runs over rows (start, width, rows, bits) of one document, one run a method.

    The document is held by one task a method, as arrays of starts and ends; the rows may come in any order.
    """

    def work(m: str, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[Key, list[tuple[np.ndarray, np.ndarray]]] = {k: [] for k in places}
        for batch in batches:
            start, width, number, *bits = (c.to_numpy(zero_copy_only=False) for c in batch.columns)
            for key, p in places.items():
                own = np.flatnonzero((number == p.rows) & (bits[p.column] >> p.bit & 1 == 1))
                first = start[own] + p.after
                last = first + (p.width or width[own]) - 1
                kind = np.int32 if not len(own) or int(last.max()) < 2**31 else np.int64
                held[key].append((first.astype(kind), last.astype(kind)))
        lists = {}
        for s in q.steps:
            key = key_of(s)
            if key not in lists:
                # Elements of a tag lie apart, so their ends are in the order of their starts.
                lists[key] = ArrayList(*(np.sort(np.concatenate([x[i] for x in held[key]] or [np.zeros(0, np.int32)])) for i in (0, 1)), places[key].level, page_rows)
                held[key] = []
        mine = {s.name: lists[key_of(s)] for s in q.steps}
        run = (MergeRun if m == "merge" else IndexRun)(q, mine, page_rows, buffers)
        run.collecting = False
        r, n = run.run(), len(buffers)
        yield pa.RecordBatch.from_arrays([pa.array(list(r.pages_read), pa.int64()), pa.array([sum(r.scanned.values())] * n, pa.int64()), pa.array([m] * n), pa.array(list(buffers), pa.int32())], names=["pages_read", "elements_scanned", "method", "buffer_pages"])

    # One exchange serves all methods.
    one = rows.repartition(1)
    return reduce(lambda a, b: a.unionByName(b), (one.mapInArrow(partial(work, m), "pages_read long, elements_scanned long, method string, buffer_pages int") for m in methods))


def unsound(cols: list[np.ndarray]) -> np.ndarray:
    """Which heads of a block (doc_id, start, end, level, parent_start or -1, reach) break an invariant of region codes.

    Stricter than validate_elements: what a head's own row holds must end before its first child and
    itself, and children of one head must lie apart.
    """
    doc, start, end, level, parent, reach = cols
    first = np.concatenate([[True], doc[1:] != doc[:-1]])
    ends = np.maximum.reduceat(np.maximum(np.maximum(start, end), reach), np.flatnonzero(first)) + 2
    base = np.concatenate([[0], np.cumsum(ends)[:-1]])[np.cumsum(first) - 1]
    at, up = base + start, base + parent
    bad = (start < 0) | (start > end) | (reach >= end)
    bad[1:] |= at[1:] == at[:-1]
    j = np.minimum(np.searchsorted(at, up), len(at) - 1)
    below = parent >= 0
    bad |= below & ~((at[j] == up) & (start[j] < start) & (end <= end[j]) & (reach[j] < start) & (level == level[j] + 1))
    # A document has one head without a parent: its first.
    bad |= below == first
    order = np.lexsort((at, up))
    a, b = order[:-1], order[1:]
    bad[b] |= below[b] & below[a] & (up[a] == up[b]) & (end[a] >= start[b])
    return bad


def unsound_heads(heads: DataFrame) -> DataFrame:
    """(n): how many heads break an invariant; one exchange by document."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield pa.RecordBatch.from_arrays([pa.array([sum(int(unsound(cols).sum()) for cols in _blocks(batches))])], names=["n"])

    flat = heads.select("doc_id", "start", "end", "level", F.coalesce("parent_start", F.lit(-1)).alias("parent_start"), "reach")
    return _dealt(flat).mapInArrow(work, "n long").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"))
