"""Texts whose sets of word shingles have at least a given Jaccard similarity.

Candidates share one of BANDS keys, each made of ROWS MinHash values: a pair of similarity s
shares none with probability (1 - s^ROWS)^BANDS, 3 in a million at 0.8.  Every link is verified
on the shingle sets themselves, so none is made below the similarity.

Pairs of one component need no test.  So that a large group of near copies costs no square of
tests, members of a key are first tested against one pivot of that key, chosen anew for each
key.  What then still shares a key across components is told apart by how many of its texts hold
a shingle.  All shingles of a text are put in order, the rarest first.  The first one that two texts
share leaves neither of them more to share than what follows it: if that is too little for the
similarity, the shingle makes no pair.  Texts that only a common passage makes alike make none.
Shingles of at most HOT_ABOVE texts are joined so, which bounds the pairs of each row.  Two similar
texts that share none of these share frequent shingles only; both then have a share of them as large
as the similarity.  Texts that have are compared by their frequent shingles within the tasks that
hold a key's texts, and only a spanning forest of what is similar leaves the task: rows stay in
proportion to the texts, while the comparisons of such a key can still grow with its square.

Defined cases: a text of fewer words than a shingle is one shingle; a text without words has
no key (its fingerprint links it); texts are compared in lower case.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import Workspace, cut, map_texts, release_finished, tidy
from .components import component_roots

SEED = 7
BANDS, ROWS = 24, 4
#: Rounds of tests against pivots before all pairs that are left.
PIVOT_ROUNDS = 2
#: A shingle that more of the open texts hold is not joined but compared within keys.
HOT_ABOVE = 256
#: Tables of at most so many narrow rows are broadcast, which spares a shuffle of what they are joined to.
BROADCAST_ROWS = 2_000_000
_BLOCK = 1 << 17
_DRAWN = np.random.Generator(np.random.PCG64(SEED)).integers(0, 1 << 64, size=(3, BANDS * ROWS), dtype=np.uint64)
_TIMES, _PLUS, _FOLD = _DRAWN[0] | np.uint64(1), _DRAWN[1], _DRAWN[2] | np.uint64(1)


def cut_small(df: DataFrame, store: Callable[[DataFrame], DataFrame] = cut) -> DataFrame:
    """df, written once, and to be broadcast if it is small."""
    df = store(df)
    return F.broadcast(df) if df.count() <= BROADCAST_ROWS else df


def shingle_hashes(raw: bytes, shingle: int) -> np.ndarray:
    """The hashes of a text's shingles, with repeats."""
    words = raw.lower().split()
    if not words:
        return np.empty(0, dtype=np.uint64)
    n = max(1, len(words) - shingle + 1)
    grams = map(b" ".join, zip(*(words[k:] for k in range(shingle)))) if len(words) >= shingle else [b" ".join(words)]
    return np.fromiter(map(xxhash.xxh64_intdigest, grams, repeat(SEED)), dtype=np.uint64, count=n)


def _keys(hashes: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """(texts, BANDS) keys of texts whose hashes begin at `starts`; none of them is empty."""
    out = np.zeros((len(starts), BANDS), dtype=np.uint64)
    for k in range(BANDS * ROWS):
        mixed = hashes * _TIMES[k] + _PLUS[k]
        mixed ^= mixed >> np.uint64(32)
        mixed *= _FOLD[k]
        band = out[:, k // ROWS]
        band ^= np.minimum.reduceat(mixed, starts)
        band *= _FOLD[k]
        band ^= band >> np.uint64(29)
    return out


def band_keys(raw: list[bytes], shingle: int) -> pa.Array:
    """Per text its keys as signed numbers; a text without words has none."""
    keys, sizes = [], np.zeros(len(raw), dtype=np.int32)
    held: list[np.ndarray] = []

    def settle() -> None:
        if held:
            lengths = np.array([len(h) for h in held])
            keys.append(_keys(np.concatenate(held), np.r_[0, np.cumsum(lengths)[:-1]]))
            held.clear()

    at = 0
    for i, text in enumerate(raw):
        hashes = shingle_hashes(text, shingle)
        if len(hashes):
            sizes[i] = BANDS
            held.append(hashes)
            at += len(hashes)
            if at >= _BLOCK:
                settle()
                at = 0
    settle()
    flat = np.concatenate(keys).reshape(-1).view(np.int64) if keys else np.empty(0, dtype=np.int64)
    return pa.ListArray.from_arrays(pa.array(np.r_[0, np.cumsum(sizes)].astype(np.int32)), pa.array(flat))


def _shared(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Batches (key, node), sorted -> each pair once, without the keys of only one node."""
    key, node = np.empty(0, dtype=np.int64), np.empty(0, dtype=np.int64)  # the last pair, not yet decided
    before = None  # the key of the pair before it

    def out(keep: np.ndarray) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(key[: len(keep)][keep]), pa.array(node[: len(keep)][keep])], names=["key", "node"])

    for batch in batches:
        if not batch.num_rows:
            continue
        key, node = (np.concatenate([old, batch.column(k).to_numpy(zero_copy_only=False)]) for k, old in enumerate((key, node)))
        first = np.r_[True, (key[1:] != key[:-1]) | (node[1:] != node[:-1])]
        key, node = key[first], node[first]
        same = key[1:] == key[:-1]
        keep = np.r_[before is not None and before == key[0], same] | np.r_[same, False]
        yield out(keep[:-1])
        before = key[-2] if len(key) > 1 else before
        key, node = key[-1:].copy(), node[-1:].copy()
    if len(key):
        yield out(np.array([before is not None and before == key[0]]))


def _similar(batches: Iterator[pa.RecordBatch], similarity: float) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        fp_a, fp_b, set_a, set_b = batch.columns
        ok = []
        for a, b in zip(set_a, set_b):
            x, y = (np.frombuffer(s.as_buffer(), dtype=np.uint64) for s in (a, b))
            both = len(np.intersect1d(x, y, assume_unique=True))
            ok.append(both >= similarity * (len(x) + len(y) - both) - 1e-9)
        yield pa.RecordBatch.from_arrays([fp_a, fp_b], names=["a", "b"]).filter(pa.array(ok, type=pa.bool_()))


def _exploded(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(node, n, shingles) -> a row for each shingle."""
    for batch in batches:
        for at in range(0, batch.num_rows, 256):
            node, n, sets = batch.slice(at, 256).columns
            grams = [np.frombuffer(s.as_buffer(), dtype=np.int64) for s in sets]
            of = np.repeat(np.arange(len(grams)), [len(g) for g in grams])
            yield pa.RecordBatch.from_arrays([node.take(pa.array(of)), n.take(pa.array(of)), pa.array(np.concatenate(grams))], names=["node", "n", "gram"])


def forest(fps: np.ndarray, n: np.ndarray, labels: np.ndarray, sizes: np.ndarray, grams: np.ndarray, similarity: float) -> tuple[list[int], list[int]]:
    """Edges between labels that connect all texts of that similarity, of n shingles each; what they share is counted among `grams` (`sizes` of them a text)."""
    order = np.argsort(labels, kind="stable")
    of = np.repeat(np.argsort(order), sizes)
    fps, n, labels = fps[order], n[order], labels[order]
    _, at, held = np.unique(grams, return_inverse=True, return_counts=True)
    common = held > 1
    column = (np.cumsum(common) - 1)[at]
    of, column = of[common[at]], column[common[at]]
    bits = np.zeros((len(n), int(common.sum() + 63) // 64), dtype=np.uint64)
    np.bitwise_or.at(bits, (of, column >> 6), np.uint64(1) << (column & 63).astype(np.uint64))
    a, b = [], []
    left, rest = np.arange(len(n)), bits  # not yet reached, and their bits
    while len(left):
        k = int(np.searchsorted(labels[left], labels[left[0]], side="right"))
        queue, left, rest = list(left[:k]), left[k:], rest[k:]
        while queue and len(left):
            t = queue.pop()
            both = np.bitwise_count(rest & bits[t]).sum(axis=1, dtype=np.int64)
            close = left[both >= similarity * (n[left] + n[t] - both) - 1e-9]
            if len(close):
                reached, first = np.unique(labels[close], return_index=True)
                a += [int(fps[t])] * len(reached)
                b += fps[close[first]].tolist()
                new = np.isin(labels[left], reached)
                queue += list(left[new])
                left, rest = left[~new], rest[~new]
    return a, b


def _forests(batches: Iterator[pa.RecordBatch], similarity: float) -> Iterator[pa.RecordBatch]:
    """Batches (key, fp, n, label, hot), sorted by key -> edges.  A key's rows may stand in several batches."""
    held: list[pa.RecordBatch] = []

    def settled() -> tuple[list[int], list[int]]:
        _, fps, n, labels, hot = (pa.concat_arrays(c) for c in zip(*(part.columns for part in held)))
        fps, n, labels = (c.to_numpy(zero_copy_only=False) for c in (fps, n, labels))
        if (labels == labels[0]).all():
            return [], []
        return forest(fps, n, labels, hot.value_lengths().to_numpy(zero_copy_only=False), hot.flatten().to_numpy(zero_copy_only=False), similarity)

    for batch in batches:
        key = batch.column(0).to_numpy(zero_copy_only=False)
        cuts = [0, *(np.flatnonzero(key[1:] != key[:-1]) + 1).tolist(), len(key)]
        a, b = [], []
        for start, stop in zip(cuts, cuts[1:]):
            if stop > start:
                if held and held[0].column(0)[0].as_py() != key[start]:
                    x, y = settled()
                    a += x
                    b += y
                    held.clear()
                held.append(batch.slice(start, stop - start))
        yield pa.RecordBatch.from_arrays([pa.array(a, type=pa.int64()), pa.array(b, type=pa.int64())], names=["a", "b"])
    if held:
        a, b = settled()
        yield pa.RecordBatch.from_arrays([pa.array(a, type=pa.int64()), pa.array(b, type=pa.int64())], names=["a", "b"])


def ranked(sets: DataFrame, similarity: float, hot_above: int = HOT_ABOVE) -> DataFrame:
    """(node, rare, hot): the shingles that a text is joined by, each with how many shingles are left from it on, and the frequent ones if they alone can make it similar."""
    grams = sets.select("node", "n", "shingles").mapInArrow(tidy(_exploded), "node long, n long, gram long")
    held = grams.groupBy("gram").agg(F.count(F.lit(1)).alias("holders")).where("holders > 1")
    # A shingle of one text alone is rarer than any other, and makes no pair.
    shared = grams.join(held, "gram").groupBy("node", "n").agg(F.sort_array(F.collect_list(F.struct("holders", "gram"))).alias("shared"))
    enough = F.ceil(F.col("n") * similarity - 1e-9).cast("int")
    placed = F.transform("shared", lambda x, k: F.struct(x["gram"].alias("gram"), (F.size("shared") - k).alias("rest"), x["holders"].alias("holders")))
    rare = F.filter(placed, lambda x: (x["rest"] >= enough) & (x["holders"] <= hot_above))
    hot = F.transform(F.filter("shared", lambda x: x["holders"] > hot_above), lambda x: x["gram"])
    out = shared.select("node", F.transform(rare, lambda x: F.struct(x["gram"].alias("gram"), x["rest"].alias("rest"))).alias("rare"), F.when(F.size(hot) >= enough, hot).otherwise(F.array().cast("array<long>")).alias("hot"))
    return out.where((F.size("rare") > 0) | (F.size("hot") > 0))


def rare_pairs(picked: DataFrame, members: DataFrame, similarity: float, store: Callable[[DataFrame], DataFrame] = cut) -> DataFrame:
    """Pairs (x, y) of members with different labels that share a rare shingle and can be similar by what is left from it on."""
    named = store(picked.select("node", F.explode("rare").alias("r")).select("node", "r.gram", "r.rest").join(members, "node"))
    right = named.select("gram", F.col("x").alias("y"), F.col("label").alias("y_label"), F.col("rest").alias("y_rest"))
    fits = F.least("rest", "y_rest") >= F.lit(similarity / (1 + similarity)) * (F.col("x.n") + F.col("y.n")) - 1e-9
    return named.join(right, "gram").where((F.col("label") < F.col("y_label")) & fits).select("x", "y")


def hot_edges(picked: DataFrame, open_rows: DataFrame, similarity: float) -> DataFrame:
    """Edges (a, b) that connect the texts of a key that are similar by frequent shingles alone."""
    hot = picked.where(F.size("hot") > 0)
    rows = open_rows.select("key", "node", "fp", "n", "label").join(hot.select("node"), "node", "left_semi")
    several = rows.groupBy("key").agg(F.min("label").alias("least"), F.max("label").alias("most")).where("least < most").select("key")
    full = rows.join(several, "key", "left_semi").join(hot.select("node", "hot"), "node").select("key", "fp", "n", "label", "hot")
    return full.repartition("key").sortWithinPartitions("key").mapInArrow(tidy(lambda batches: _forests(batches, similarity)), "a long, b long")


def similar_edges(texts: DataFrame, keyed: DataFrame, edges: DataFrame, similarity: float, shingle: int, space: Workspace) -> DataFrame:
    """Edges (a, b) between fingerprints that, with `edges`, connect all texts of that similarity found.

    texts: (id, node, text); keyed: (id, node, fp, keys); equal texts have equal nodes.
    What lies between is written to `space`; shuffle files of a step go with it.
    """
    store = space.stored
    rows = keyed.select(F.explode("keys").alias("key"), "node")
    shared = store(rows.repartition("key").sortWithinPartitions("key", "node").mapInArrow(tidy(_shared), "key long, node long"))
    one = keyed.select("id", "node", "fp").join(shared.select("node").distinct(), "node", "left_semi").groupBy("node").agg(F.min("id").alias("id"), F.min("fp").alias("fp"))
    one = store(one)
    release_finished(space.spark)

    def labelled(rows: DataFrame) -> DataFrame:
        """The rows of keys that hold several components, with the component as label."""
        roots = component_roots(edges, store=store).withColumnRenamed("node", "fp_node")
        named = rows.join(roots, rows.fp == F.col("fp_node"), "left").select(*rows.columns, F.coalesce("root", "fp").alias("label"))
        several = named.groupBy("key").agg(F.min("label").alias("least"), F.max("label").alias("most")).where("least < most").select("key")
        out = store(named.join(several, "key", "left_semi"))
        del roots, named, several
        release_finished(space.spark)
        return out

    def work(raw: list[bytes]) -> dict:
        sets = [np.unique(shingle_hashes(x, shingle)) for x in raw]
        return {"n": pa.array([len(s) for s in sets], type=pa.int64()), "shingles": [s.tobytes() for s in sets]}

    open_rows = labelled(shared.join(one.select("node", "fp"), "node"))
    wanted = cut_small(one.join(open_rows.select("node").distinct(), "node", "left_semi").select(F.col("node").alias("one"), F.col("id").alias("one_id")), store)
    found = texts.join(wanted, (F.col("node") == F.col("one")) & F.col("id").eqNullSafe(F.col("one_id")), "left_semi")
    sets = store(map_texts(found, "text", ["node"], [T.StructField("n", T.LongType()), T.StructField("shingles", T.BinaryType())], work))
    open_rows = open_rows.join(sets.select("node", "n").distinct(), "node")

    def verified(pairs: DataFrame) -> DataFrame:
        """Edges of those pairs of structs x and y of (node, fp, n) that are similar."""
        fits = F.least("x.n", "y.n") >= F.lit(similarity) * F.greatest("x.n", "y.n") - 1e-9
        close = pairs.where(fits).select(F.least("x", "y").alias("x"), F.greatest("x", "y").alias("y")).distinct()
        side = lambda s: sets.select(F.col("node").alias(f"{s}_node"), F.col("shingles").alias(f"{s}_set"))
        flat = close.select("x.fp", F.col("y.fp").alias("fp_y"), F.col("x.node").alias("x_node"), F.col("y.node").alias("y_node"))
        both = flat.join(side("x"), "x_node").join(side("y"), "y_node").select("fp", "fp_y", "x_set", "y_set")
        return both.mapInArrow(tidy(lambda batches: _similar(batches, similarity)), "a long, b long")

    for turn in range(PIVOT_ROUNDS + 1):
        if turn:
            open_rows = labelled(open_rows.drop("label"))
        member = F.struct("node", "fp", "n")
        left = open_rows.select("key", member.alias("x"), "label")
        if turn < PIVOT_ROUNDS:
            drawn = F.struct(F.xxhash64(F.lit(turn), "key", "node").alias("h"), member.alias("y"), F.col("label").alias("y_label"))
            pivot = open_rows.groupBy("key").agg(F.min(drawn).alias("pivot"))
            pairs = left.join(pivot, "key").where(F.col("label") != F.col("pivot.y_label")).select("x", "pivot.y")
        else:
            picked = store(ranked(sets.join(open_rows.select("node").distinct(), "node", "left_semi"), similarity))
            release_finished(space.spark)
            pairs = rare_pairs(picked, open_rows.select("node", member.alias("x"), "label").distinct(), similarity, store)
            edges = edges.union(hot_edges(picked, open_rows, similarity))
        edges = store(edges.union(verified(pairs)))
        del pairs
        release_finished(space.spark)
    return edges
