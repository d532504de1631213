"""Cursor runs over many documents at once: the moves and counters of `holistic.py`, taken by arrays.

All documents of a block go through a query side by side.  A tick takes each of them one handled
element or one repairing move of its own run further, so none waits for another; documents whose
run has ended are put away.  Settling a run twice moves nothing the second time, so a tick settles anew.

Taken together are documents whose lists fit a page each and none of whose elements lies in another of
its list: a stack then holds one frame, and a page counts once.  The others are left to single runs.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import lru_cache, reduce

import numpy as np

from ..query.tree import CHILD, AllOf, Node, Step, Twig
from .holistic import Shape
from .lists import FAN

#: Where exhausted lists start and end.
END = 1 << 62
#: Lists of more rows are not taken together, however large a page is: the costs of seeks are a table of so many places squared.
LANE_ROWS = 256


class Lane:
    """A list of all documents of a block, one behind the other, with an element at infinity after each document's."""

    def __init__(self, rows: tuple[np.ndarray, np.ndarray, np.ndarray], cuts: np.ndarray):
        self.starts, self.ends, level = rows
        #: Whether none of the elements lies in another.
        self.flat = bool((self.ends[1:] > self.ends[:-1]).all())
        docs = np.arange(len(cuts) - 1)
        self.start, self.end, self.level = (np.insert(x, cuts[1:], v) for x, v in ((self.starts, END), (self.ends, END), (level, -1)))
        self.first, self.stop = cuts[:-1] + docs, cuts[1:] + docs
        self.sizes = np.diff(cuts)


@lru_cache
def seek_costs(n: int) -> tuple[np.ndarray, np.ndarray, int]:
    """What `Cursor._first` inspects in a list of up to n rows: entries, and levels as bits, each by whether
    nothing is found, the place before and the place found (the list's size if none); and the number of levels.
    """
    a, r = np.meshgrid(np.arange(n + 1), np.arange(n + 1), indexing="ij")
    levels = 1
    while FAN ** (levels - 1) < n:
        levels += 1
    entries, seen = np.zeros((2, n + 1, n + 1), np.int64), np.zeros((2, n + 1, n + 1), np.int64)
    for missed in (0, 1):
        place, live = a + 1, r > a
        for k in range(levels):
            length = -(-r // FAN**k)
            node = r // FAN**k
            stop = -(-place // FAN) * FAN
            if missed:
                stop = np.minimum(stop, length)
                hit = np.zeros_like(live)
            else:
                hit = live & (node < stop)
            looked = np.where(live, np.maximum(np.where(hit, node + 1, stop) - place, 0), 0)
            entries[missed] += looked
            seen[missed] |= (looked > 0).astype(np.int64) << k
            for down in range(k):
                entries[missed] += np.where(hit, r // FAN**down % FAN + 1, 0)
                seen[missed] |= hit.astype(np.int64) << down
            live = live & ~hit
            if missed:
                live &= np.maximum(place, stop) < length
            place = stop // FAN
    return entries, seen, levels


def places(x: np.ndarray) -> np.ndarray:
    return x.nonzero()[0]


def truth(n: Node, of: Callable[[Step], np.ndarray]) -> np.ndarray:
    if isinstance(n, Step):
        return of(n)
    return reduce(np.logical_and if isinstance(n, AllOf) else np.logical_or, (truth(c, of) for c in n.children))


def gate_start(n: Node, of: Callable[[Step], np.ndarray]) -> np.ndarray:
    if isinstance(n, Step):
        return of(n)
    return reduce(np.maximum if isinstance(n, AllOf) else np.minimum, (gate_start(c, of) for c in n.children))


class MergeRuns:
    """One query's merge runs over some documents of a block."""

    #: What a document holds by step, and is put away with it.
    BY_STEP = ("at", "start", "end", "first", "stop", "slot", "slot_end", "bits", "complete")

    def __init__(self, twig: Twig, lanes: list[Lane], docs: np.ndarray, page_rows: int):
        shape = Shape.of(twig)
        self.steps, self.above, self.under, self.number = shape.steps, shape.above, shape.under, shape.number
        self.below = [sorted(x) for x in shape.below]
        self.filtered, self.leaf_outputs, self.reported, self.chains = shape.filtered, shape.leaf_outputs, shape.reported, shape.chains
        self.inner = [k for k, c in enumerate(self.under) if c]
        self.lanes, self.doc, self.page_rows = lanes, docs, page_rows
        n, all_steps = len(docs), range(len(lanes))
        self.first = [x.first[docs] for x in lanes]
        self.stop = [x.stop[docs] for x in lanes]
        self.at = [x.copy() for x in self.first]
        self.start = [x.start[at] for x, at in zip(lanes, self.at)]
        self.end = [x.end[at] for x, at in zip(lanes, self.at)]
        self.slot = [np.full(n, -1) for _ in all_steps]
        self.slot_end = [np.full(n, -1) for _ in all_steps]
        #: Of the stacked frame: the filtering steps met, and whether all that it needs is.
        self.bits = [np.zeros(n, np.int64) for _ in all_steps]
        self.complete = [np.zeros(n, bool) for _ in all_steps]
        self.inside: list[np.ndarray] = [np.zeros(n, bool) for _ in all_steps]
        self.able: list[np.ndarray] = [np.zeros(n, bool) for _ in all_steps]
        self.front: list[np.ndarray] = [np.full(n, k) for k in all_steps]
        self.front_start: list[np.ndarray] = list(self.start)
        self.paths: dict[str, list[list[np.ndarray]]] = {x: [] for x in self.leaf_outputs}
        self.reports: dict[str, list[np.ndarray]] = {x: [] for x in self.reported}
        self.scanned = 0
        #: Document -> pages read, where they are more than one for each of a few lists.
        self.pages: list[tuple[np.ndarray, np.ndarray]] = []

    # --- moves

    def place(self, k: int, i: np.ndarray, to: np.ndarray) -> None:
        self.at[k][i] = to
        self.start[k][i] = self.lanes[k].start[to]
        self.end[k][i] = self.lanes[k].end[to]

    def advance(self, k: int, i: np.ndarray) -> None:
        self.place(k, i, self.at[k][i] + 1)

    def to_end(self, k: int, i: np.ndarray, least: np.ndarray) -> np.ndarray:
        """The first place whose element ends at `least` or later, for elements that end before."""
        return np.minimum(np.searchsorted(self.lanes[k].ends, least) + self.doc[i], self.stop[k][i])

    # --- states and fronts

    def states(self, k: int) -> None:
        """Brings up to date what lies inside step k's elements and whether they head a match."""
        start, end = self.start[k], self.end[k]
        for c in self.under[k]:
            self.inside[c] = (start < self.start[c]) & (self.start[c] < end)
        self.able[k] = reduce(np.logical_and, (truth(n, self.heads) for n in self.steps[k].children), start < END)

    def heads(self, s: Step) -> np.ndarray:
        k = self.number[s.name]
        return self.inside[k] & self.able[k] if self.under[k] else self.inside[k]

    def starts_of(self, s: Step) -> np.ndarray:
        return self.start[self.number[s.name]]

    def gate(self, k: int) -> np.ndarray:
        return reduce(np.maximum, (gate_start(n, self.starts_of) for n in self.steps[k].children))

    def deeper(self, k: int) -> tuple[np.ndarray, np.ndarray] | None:
        """The first front that lies below a step under k: its start and step."""
        best = None
        for c in self.under[k]:
            if not self.under[c]:
                continue
            start = np.where(self.front[c] != c, self.front_start[c], END)
            if best is None:
                best = start, self.front[c]
            else:
                best = np.minimum(best[0], start), np.where(start < best[0], self.front[c], best[1])
        return best

    def fronts(self, k: int, deeper: tuple[np.ndarray, np.ndarray] | None, among: np.ndarray | None = None) -> None:
        first, *rest = self.under[k]
        start, step = self.start[first], np.full(len(self.doc), first)
        for c in rest:
            step = np.where(self.start[c] < start, c, step)
            start = np.minimum(self.start[c], start)
        own = self.able[k] & (self.start[k] < start)
        start, step = np.where(own, self.start[k], start), np.where(own, k, step)
        if deeper is not None:
            took = deeper[0] < END if among is None else (deeper[0] < END) & among
            start, step = np.where(took, deeper[0], start), np.where(took, deeper[1], step)
        self.front[k], self.front_start[k] = step, start

    def settle(self) -> np.ndarray | None:
        """Brings all fronts up to date; of which documents they are, None for all."""
        for k in reversed(self.inner):
            deeper, limit = self.deeper(k), self.gate(k)
            behind = self.end[k] < limit
            if deeper is not None:
                behind &= deeper[0] == END
            i = places(behind)
            if len(i):
                self.place(k, i, self.to_end(k, i, limit[i]))
            self.states(k)
            self.fronts(k, deeper)
        return None

    # --- the loop

    def run(self) -> None:
        while len(self.doc):
            if not self.inner:
                self.front_start[0] = self.start[0]
            ready = self.settle()
            rest = reduce(np.minimum, self.start[1:], np.full(len(self.doc), END))
            over = (self.front_start[0] == END) | ((self.start[0] == END) & (self.slot_end[0] <= rest))
            live = ~over
            if ready is not None:
                over &= ready
                live &= ready
            step = self.front[0]
            for k in range(len(self.steps)):
                i = places(live & (step == k))
                if len(i):
                    self.handle(k, i)
                    self.advance(k, i)
            n = np.count_nonzero(over)
            if n * 5 > len(over):
                self.put_away(over)

    def put_away(self, over: np.ndarray) -> None:
        self.count(places(over))
        keep = places(~over)
        self.doc = self.doc[keep]
        for name in self.BY_STEP:
            setattr(self, name, [x[keep] for x in getattr(self, name)])
        # The rest is settled anew; the fronts of leaves are themselves.
        self.front = [x[keep] for x in self.front]

    def count(self, i: np.ndarray) -> None:
        """The counters of documents whose runs have ended: each list was read from its first row on."""
        pages = np.zeros(len(i), np.int64)
        for at, first, stop in zip(self.at, self.first, self.stop):
            looked = np.minimum(at[i] + 1, stop[i]) - first[i]
            self.scanned += int(looked.sum())
            pages += looked > 0
        self.pages.append((self.doc[i], pages))

    def handle(self, k: int, i: np.ndarray) -> None:
        s, up, start = self.steps[k], self.above[k], self.start[k][i]
        for own in [k] if up < 0 else [up, k]:
            gone = i[self.slot_end[own][i] < start]
            self.slot[own][gone] = self.slot_end[own][gone] = -1
        if up >= 0:
            i = i[self.slot[up][i] >= 0]
        at = self.at[k][i]
        if s.children:
            self.slot[k][i], self.slot_end[k][i] = at, self.end[k][i]
            self.bits[k][i], self.complete[k][i] = 0, False
        elif self.filtered[s.name]:
            self.hit(k, i, self.lanes[k].level[at])
        if s.name in self.leaf_outputs:
            self.emit(k, i, at)

    def hit(self, k: int, i: np.ndarray, level: np.ndarray) -> None:
        """Complete elements of a filtering step: noted at the stacked elements above them."""
        s, up = self.steps[k], self.above[k]
        frame = self.slot[up][i]
        new = (frame >= 0) & (self.bits[up][i] >> k & 1 == 0)
        if s.axis == CHILD:
            new &= self.lanes[up].level[frame] == level - 1
        i = i[new]
        self.bits[up][i] |= 1 << k
        i = i[~self.complete[up][i]]
        above = self.steps[up]
        parts = [c for c in above.children if self.filtered[above.name] or not isinstance(c, Step)]
        bits = self.bits[up][i]
        i = i[reduce(np.logical_and, (truth(c, lambda x: bits >> self.number[x.name] & 1 == 1) for c in parts), np.ones(len(i), bool))]
        if not len(i):
            return
        self.complete[up][i] = True
        frame = self.slot[up][i]
        if self.filtered[above.name]:
            self.hit(up, i, self.lanes[up].level[frame])
        elif above.name in self.reported:
            self.reports[above.name].append(frame)

    def emit(self, k: int, i: np.ndarray, at: np.ndarray) -> None:
        """The root-to-leaf paths that end in these elements; one with a wrong child edge is left out."""
        path, level, name = [at], self.lanes[k].level[at], self.steps[k].name
        while self.above[k] >= 0:
            up = self.above[k]
            frame = self.slot[up][i]
            ok = frame >= 0
            if self.steps[k].axis == CHILD:
                ok &= self.lanes[up].level[frame] == level - 1
            i, path, frame = i[ok], [x[ok] for x in path], frame[ok]
            path, level, k = [frame, *path], self.lanes[up].level[frame], up
        if self.steps[k].axis == CHILD:
            path = [x[level == 1] for x in path]
        self.paths[name].append(path)

    # --- what was found

    def n_out(self) -> int:
        """The number of output twigs: the paths merged on their shared steps, of steps that are reported only reported elements."""
        rows: dict[str, np.ndarray] | None = None
        for leaf, names in self.chains.items():
            mine = {n: np.concatenate([np.zeros(0, np.int64), *[p[j] for p in self.paths[leaf]]]) for j, n in enumerate(names)}
            for n in names:
                if n in self.reported:
                    said = np.zeros(len(self.lanes[self.number[n]].start), bool)
                    for x in self.reports[n]:
                        said[x] = True
                    ok = said[mine[n]]
                    mine = {m: x[ok] for m, x in mine.items()}
            if rows is None:
                rows = mine
                continue
            left, right = self._keys(rows, mine, [n for n in names if n in rows])
            order = np.argsort(right, kind="stable")
            low, high = (np.searchsorted(right[order], left, side) for side in ("left", "right"))
            times = high - low
            a = np.repeat(np.arange(len(left)), times)
            b = order[np.arange(len(a)) - np.repeat(np.cumsum(times) - times, times) + np.repeat(low, times)]
            rows = {n: x[a] for n, x in rows.items()} | {n: x[b] for n, x in mine.items() if n not in rows}
        return len(next(iter(rows.values()))) if rows else 0

    @staticmethod
    def _keys(a: dict[str, np.ndarray], b: dict[str, np.ndarray], names: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Numbers that are equal where all the named columns are."""
        n = len(a[names[0]])
        key = np.zeros(n + len(b[names[0]]), np.int64)
        for name in names:
            column = np.concatenate([a[name], b[name]])
            key = np.unique(key * (int(column.max(initial=0)) + 1) + column, return_inverse=True)[1]
        return key[:n], key[n:]


class IndexRuns(MergeRuns):
    """One query's index runs, broken edges ranked as `min_cardinality` does."""

    BY_STEP = (*MergeRuns.BY_STEP, "seen", "rank")

    def __init__(self, twig: Twig, lanes: list[Lane], docs: np.ndarray, page_rows: int):
        super().__init__(twig, lanes, docs, page_rows)
        self.entries, self.levels, self.n_levels = seek_costs(min(page_rows, LANE_ROWS))
        size = [x.sizes[docs] for x in lanes]
        self.scanned = sum(np.count_nonzero(x) for x in size)
        #: Levels that were looked at: the list itself, then those of the tree over starts, then those of that over ends.
        self.seen = [(x > 0).astype(np.int64) for x in size]
        # Ties go to the step that stands first and to its last child.
        self.needs = [(k, n) for k, s in enumerate(self.steps) for n in reversed(s.children)]
        few = lambda s: -size[self.number[s.name]]
        self.rank: list[np.ndarray] = []
        if self.needs:
            by = np.stack([-gate_start(n, few) for _, n in self.needs])
            place = np.empty_like(by)
            np.put_along_axis(place, np.argsort(by, axis=0, kind="stable"), np.arange(len(by))[:, None], 0)
            self.rank = list(place)
        self.repairs = [[m for m, (p, _) in enumerate(self.needs) if p in inside] for inside in self.below]

    def advance(self, k: int, i: np.ndarray) -> None:
        to = self.at[k][i] + 1
        self.scanned += np.count_nonzero(to < self.stop[k][i])
        self.place(k, i, to)

    def finish(self, k: int, i: np.ndarray) -> None:
        self.place(k, i, self.stop[k][i])

    def _seek(self, k: int, i: np.ndarray, to: np.ndarray, up: int) -> None:
        first = self.first[k][i]
        missed = (to == self.stop[k][i]).astype(np.int64)
        a, r = self.at[k][i] - first, to - first
        self.scanned += int(self.entries[missed, a, r].sum())
        looked = self.levels[missed, a, r]
        self.seen[k][i] |= looked & 1 | looked >> 1 << up
        self.place(k, i, to)

    def seek_ancestor(self, k: int, i: np.ndarray, start: np.ndarray) -> None:
        """As the cursor does, for elements that end before `start`."""
        never = start == END
        if never.any():
            self.finish(k, i[never])
            i, start = i[~never], start[~never]
        if len(i):
            self._seek(k, i, self.to_end(k, i, start), self.n_levels)

    def seek_after(self, k: int, i: np.ndarray, start: np.ndarray) -> None:
        """As the cursor does, for elements that start no later than `start`."""
        if len(i):
            self._seek(k, i, np.minimum(np.searchsorted(self.lanes[k].starts, start, "right") + self.doc[i], self.stop[k][i]), 1)

    def settle(self) -> np.ndarray | None:
        asked: dict[int, np.ndarray] = {0: np.ones(len(self.doc), bool)}
        for k in self.inner:
            for c in self.under[k]:
                asked[c] = asked[k] & (self.slot[k] >= 0)
        ready = np.ones(len(self.doc), bool)
        for k in reversed(self.inner):
            self.states(k)
            empty = asked[k] & (self.slot[k] < 0)
            i = places(empty & ~self.able[k])
            if len(i):
                done = self.start[k][i] == END
                for c in self.below[k]:
                    j = i[done & (self.start[c][i] < END)]
                    if len(j):
                        self.finish(c, j)
                i = i[~done]
                if len(i):
                    self.repair(k, i)
                    ready[i] = False
            i = places(empty & self.able[k])
            if len(i):
                for c in self.under[k]:
                    j = i[self.start[c][i] <= self.start[k][i]]
                    self.seek_after(c, j, self.start[k][j])
            stacked = asked[k] & (self.slot[k] >= 0) & ready
            deeper, limit = self.deeper(k), self.gate(k)
            behind = stacked & (self.end[k] < limit)
            if deeper is not None:
                behind &= deeper[0] == END
            i = places(behind)
            if len(i):
                self.seek_ancestor(k, i, limit[i])
                self.states(k)
            self.fronts(k, deeper, stacked)
        return ready

    def repair(self, k: int, i: np.ndarray) -> None:
        """One move of k's subtree that its element cannot head a match without."""
        best, pick = np.full(len(i), len(self.needs)), np.full(len(i), -1)
        for m in self.repairs[k]:
            p, n = self.needs[m]
            broken = (self.start[p][i] < END) & ~truth(n, lambda s: self.inside[self.number[s.name]][i]) & (self.rank[m][i] < best)
            best, pick = np.where(broken, self.rank[m][i], best), np.where(broken, m, pick)
        if (pick < 0).any():
            raise AssertionError("nothing to repair")
        for m in self.repairs[k]:
            j = i[pick == m]
            if not len(j):
                continue
            p, n = self.needs[m]
            gate = gate_start(n, lambda s: self.start[self.number[s.name]][j])
            outer = (gate == END) | (self.end[p][j] < gate)
            if outer.any():
                self.seek_ancestor(p, j[outer], gate[outer])
                j = j[~outer]
            if not len(j):
                continue
            members = self._members(n)
            behind, start = np.full(len(j), members[0]), self.start[members[0]][j]
            for c in members[1:]:
                behind = np.where(self.start[c][j] < start, c, behind)
                start = np.minimum(self.start[c][j], start)
            if (start > self.start[p][j]).any():
                raise AssertionError("a repair moved nothing")
            for c in members:
                x = j[behind == c]
                self.seek_after(c, x, self.start[p][x])

    def _members(self, n: Node) -> list[int]:
        return [self.number[n.name]] if isinstance(n, Step) else [k for c in n.children for k in self._members(c)]

    def count(self, i: np.ndarray) -> None:
        self.pages.append((self.doc[i], sum(np.bitwise_count(x[i]).astype(np.int64) for x in self.seen)))


def together(twig: Twig, lanes: list[Lane], kind: str, page_rows: int, buffer_pages: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Elements scanned, pages read and output twigs, summed over the documents taken together; the documents
    that were not; and those of more pages than the buffer has, whose pages read are left out of the sum.
    """
    fits = np.ones(len(lanes[0].sizes), bool)
    for x in lanes:
        fits &= (x.sizes <= min(page_rows, LANE_ROWS)) & x.flat
    runs = (MergeRuns if kind == "merge" else IndexRuns)(twig, lanes, places(fits), page_rows)
    runs.run()
    docs, pages = (np.concatenate([np.zeros(0, np.int64), *x]) for x in (zip(*runs.pages) if runs.pages else ((), ())))
    many = pages > buffer_pages
    return np.array([runs.scanned, int(pages[~many].sum()), runs.n_out()]), places(~fits), docs[many]
