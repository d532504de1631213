"""SimHash fingerprints, linked within three bits by multi-index hashing.

A fingerprint is cut into two halves of 32 bits.  Of two fingerprints within three bits
one half differs by at most one bit, so each fingerprint looks up the ball of radius one
around each half (33 keys) in a table of exact halves; all 64 bits are then compared.
A half that very many fingerprints share is looked up again by quarters of the other
half, where the same argument holds; no group can then pass 65,536 table entries.
Of the pairs that a key finds only a spanning forest leaves the task.

Defined cases: a null or empty text has fingerprint zero and links like any other; rows
that repeat share one fingerprint; a null doc_id never becomes a component's id (unless
no row of the component has one: then it is null); an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import near_copies
from .common import Workspace, cut, fresh, map_texts, release_finished, table, tidy
from .components import component_roots

SEED = 42
SHINGLE = 3
MAX_BITS = 3
#: A half that more fingerprints than this share is refined by the other half's quarters.
REFINE_ABOVE = 2048
_BLOCK = 1 << 18


def fingerprint(raw: bytes) -> int:
    """As a signed 64-bit number."""
    words = raw.lower().split()
    if not words:
        return 0
    if len(words) < SHINGLE:
        shingles, n = [b" ".join(words)], 1
    else:
        shingles, n = map(b" ".join, zip(words, words[1:], words[2:])), len(words) - SHINGLE + 1
    hashes = np.fromiter(map(xxhash.xxh64_intdigest, shingles, repeat(SEED)), dtype=np.uint64, count=n)
    ones = np.zeros(64, dtype=np.int64)
    for at in range(0, n, _BLOCK):
        part = hashes[at : at + _BLOCK]
        ones += np.unpackbits(part.view(np.uint8).reshape(len(part), 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > n, bitorder="little").view(np.int64)[0])


def fingerprints(df: DataFrame, text_col: str = "text", keep: list[str] | None = None) -> tuple[DataFrame, str]:
    """`keep` (all columns by default) and a column of fingerprints as longs, and its name."""
    keep = list(df.columns) if keep is None else keep
    name = fresh(df, "fp")

    def work(raw: list[bytes]) -> dict:
        return {name: pa.array([fingerprint(x) for x in raw], type=pa.int64())}

    return map_texts(df, text_col, keep, [T.StructField(name, T.LongType())], work), name


def forest(fps: np.ndarray, own: np.ndarray) -> tuple[list[int], list[int]]:
    """Edges of a spanning forest of the links between table entries (own) and all entries of a key."""
    label = np.arange(len(fps))
    bits = fps.view(np.uint64)  # of a negative number the bits of its absolute value would be counted
    a, b = [], []
    for t in np.flatnonzero(own):
        near = np.flatnonzero(np.bitwise_count(bits ^ bits[t]) <= MAX_BITS)
        labels, first = np.unique(label[near], return_index=True)
        if len(labels) > 1:
            mine = label[t]
            for root, j in zip(labels, near[first]):
                if root != mine:
                    a.append(int(fps[t]))
                    b.append(int(fps[j]))
            label[np.isin(label, labels)] = mine
    return a, b


def _edges_by_key(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Batches sorted by key -> edges.  A key's rows may stand in several batches."""
    rest: tuple | None = None

    def out(a: list[int], b: list[int]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(a, type=pa.int64()), pa.array(b, type=pa.int64())], names=["a", "b"])

    def runs(key: np.ndarray, fps: np.ndarray, own: np.ndarray) -> pa.RecordBatch:
        cuts = np.flatnonzero(np.diff(key)) + 1
        start, stop = np.r_[0, cuts], np.r_[cuts, len(key)]
        with_own = np.add.reduceat(own.astype(np.int64), start) > 0
        a, b = [], []
        for i in np.flatnonzero((stop - start > 1) & with_own):
            x, y = forest(fps[start[i] : stop[i]], own[start[i] : stop[i]])
            a += x
            b += y
        return out(a, b)

    for batch in batches:
        if not batch.num_rows:
            continue
        key, fps, own = (batch.column(k).to_numpy(zero_copy_only=False) for k in range(3))
        if rest is not None:
            key, fps, own = (np.concatenate(x) for x in zip(rest, (key, fps, own)))
        last = int(np.searchsorted(key, key[-1]))
        rest = key[last:].copy(), fps[last:].copy(), own[last:].copy()
        if last:
            yield runs(key[:last], fps[:last], own[:last])
    if rest is not None:
        yield runs(*rest)


def probes(fps: DataFrame, refine_above: int = REFINE_ABOVE, store_hot: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    """(key, fp, own): the table entries (own) and the balls around them, hot halves refined (written by `store_hot` and broadcast if they are few)."""
    halves = F.explode(F.array(F.struct(F.lit(0).alias("side"), F.col("fp").bitwiseAND(F.lit(0xFFFFFFFF)).alias("half")), F.struct(F.lit(1).alias("side"), F.shiftrightunsigned("fp", 32).alias("half"))))
    base = fps.select("fp", halves.alias("h")).select("fp", "h.side", "h.half")
    ball = F.explode(F.array(*[F.lit(m) for m in [0, *(1 << k for k in range(32))]])).alias("mask")
    rows = base.select("fp", "side", "half", ball).select("fp", "side", F.col("half").bitwiseXOR(F.col("mask")).alias("half"), (F.col("mask") == 0).alias("own"))
    # At most one hot half for every `refine_above` fingerprints; joined by Spark's own size check.
    hot = base.groupBy("side", "half").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > refine_above).select("side", "half", F.lit(True).alias("hot"))
    marked = rows.join(near_copies.cut_small(hot, store_hot) if store_hot else hot, ["side", "half"], "left")
    plain = marked.where(F.col("hot").isNull()).select(F.xxhash64("side", "half").alias("key"), "fp", "own")
    other = F.when(F.col("side") == 0, F.shiftrightunsigned("fp", 32)).otherwise(F.col("fp").bitwiseAND(F.lit(0xFFFFFFFF)))
    quarters = F.explode(F.array(F.struct(F.lit(2).alias("q"), other.bitwiseAND(F.lit(0xFFFF)).alias("v")), F.struct(F.lit(3).alias("q"), F.shiftrightunsigned(other, 16).alias("v"))))
    ball = F.explode(F.array(*[F.lit(m).cast("long") for m in [0, *(1 << k for k in range(16))]])).alias("mask")
    fine = marked.where(F.col("hot").isNotNull()).select("fp", "own", "side", "half", quarters.alias("x")).select("fp", "own", "side", "half", "x.q", "x.v", ball)
    fine = fine.select(F.xxhash64("side", "half", "q", F.col("v").bitwiseXOR(F.col("mask"))).alias("key"), "fp", (F.col("own") & (F.col("mask") == 0)).alias("own"))
    return plain.union(fine)


def linked(fps: DataFrame, refine_above: int = REFINE_ABOVE, store_hot: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    """Edges (a, b) that connect all fingerprints (fps: distinct longs in column fp) within three bits."""
    rows = probes(fps, refine_above, store_hot).repartition("key").sortWithinPartitions("key")
    return rows.mapInArrow(tidy(_edges_by_key), "a long, b long")


def classes(found: DataFrame, id_col: str, fp_col: str, more: Callable[[DataFrame], DataFrame] | None = None, store: Callable[[DataFrame], DataFrame] = cut) -> DataFrame:
    """(fp, component_id) for each distinct fingerprint of `found`; `more` may add to the edges."""
    distinct = store(found.groupBy(F.col(fp_col).alias("fp")).agg(F.min(id_col).alias("least_id")))
    edges = linked(distinct.select("fp"), store_hot=store if more else None)
    roots = component_roots(more(store(edges)) if more else edges, store=store)
    named = distinct.join(roots, distinct.fp == roots.node, "left").select("fp", "least_id", F.coalesce("root", "fp").alias("root"))
    ids = named.groupBy("root").agg(F.min("least_id").alias("component_id"))
    return named.join(ids, "root").select("fp", "component_id")


def near_duplicates(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per row of df: its id, fp (long) and component_id, the smallest id reachable over links."""
    found, fp = fingerprints(df.select(id_col, text_col), text_col, [id_col])
    found = cut(found)
    named = classes(found, id_col, fp).withColumnRenamed("fp", "fp_key")
    return found.join(named, found[fp] == named.fp_key).select(id_col, F.col(fp).alias("fp"), "component_id")


def _marks(work: DataFrame, print_of: str, id_col: str, text_col: str, similarity: float | None, shingle: int, space: Workspace) -> DataFrame:
    """(mark_id, mark_print, goes), checkpointed: the rows that go, and (goes is false) the ones to keep once of several.  Needs nothing of `space` afterwards."""
    if similarity is None:
        found, fp = fingerprints(work, text_col, [id_col, print_of])
        found, more = space.stored(found), None
    else:
        fp, keys = fresh(work, "fp"), fresh(work, "keys")

        def both(raw: list[bytes]) -> dict:
            return {fp: pa.array([fingerprint(x) for x in raw], type=pa.int64()), keys: near_copies.band_keys(raw, shingle)}

        found = space.stored(map_texts(work, text_col, [id_col, print_of], [T.StructField(fp, T.LongType()), T.StructField(keys, T.ArrayType(T.LongType()))], both))
        space.suit(found.count() * near_copies.BANDS)
        texts = work.select(F.col(id_col).alias("id"), F.col(print_of).alias("node"), F.col(text_col).alias("text"))
        keyed = found.select(F.col(id_col).alias("id"), F.col(print_of).alias("node"), F.col(fp).alias("fp"), F.col(keys).alias("keys"))
        more = lambda edges: near_copies.similar_edges(texts, keyed, edges, similarity, shingle, space)
        found = found.drop(keys)
    named = classes(found, id_col, fp, more, space.stored).withColumnRenamed("fp", "fp_key")
    judged = found.join(named, found[fp] == named.fp_key)
    first = F.col(id_col).eqNullSafe(F.col("component_id"))
    goes = judged.where(~first).select(F.col(id_col).alias("mark_id"), F.col(print_of).alias("mark_print")).distinct()
    again = judged.where(first).groupBy(F.col(id_col).alias("mark_id"), F.col(print_of).alias("mark_print")).agg((F.count(F.lit(1)) > 1).alias("many"))
    marks = goes.select("mark_id", "mark_print", F.lit(True).alias("goes")).union(again.where("many").select("mark_id", "mark_print", F.lit(False).alias("goes")))
    return near_copies.cut_small(marks, lambda df: cut(space.gathered(df)))


def keep_first(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", similarity: float | None = None, shingle: int = 5) -> DataFrame:
    """df without the near copies: of each component the row whose id is smallest (one of rows that repeat).

    With a `similarity`, texts whose sets of `shingle` words are as similar are linked too.
    """
    print_of = fresh(df, "text_print")
    work = df.withColumn(print_of, F.xxhash64(text_col))
    with Workspace(df.sparkSession, "near_copies") as space:
        marks = _marks(work, print_of, id_col, text_col, similarity, shingle, space)
    release_finished(df.sparkSession)
    same = F.col(id_col).eqNullSafe(F.col("mark_id")) & F.col(print_of).eqNullSafe(F.col("mark_print"))
    marked = work.join(marks, same, "left")
    once = marked.where(F.col("goes").isNull()).select(*work.columns)
    twice = work.join(marks.where(~F.col("goes")), same, "left_semi").dropDuplicates([id_col, print_of])
    return once.unionByName(twice).drop(print_of)


def op6_simhash_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = near_duplicates(table(spark, sf_dir, "documents"))
    return out.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
