"""Removal of byte strings of a given length that stand anywhere else in the corpus.

A string of `length` bytes (400) that occurs twice holds the same anchor at the same place in
both: the leftmost of its 64-byte grams with the smallest hash.  So texts are cut into runs of
neighbouring strings that share an anchor (one for about 170 bytes), runs are brought together
by the anchor's hash, and only runs whose anchor occurs twice are looked at again.  The same is
done in words (strings of 50, grams of 8), since a passage of fifty words may have fewer than 400
bytes: how many words such strings cover is counted, and nothing is removed for it.

* Runs whose whole content occurs twice are repeated wholly.  Contents are told apart by 128 bits
  of a cryptographic digest, so equal ones need no second look at their bytes.
* The others, at the borders of repeats, are compared with one run of each other content of the
  anchor.  What stands from the anchor on is put in order by a merge sort whose comparisons find
  common extensions by binary search over prefix polynomial hashes and verify them symbol by
  symbol; what stands before it is sorted backwards in the same way.  Neighbours in both orders
  then say which contents share a string with so many symbols before the anchor: they are in one
  class of the first order and in one of the second.  That takes n log n for n contents.
* An anchor with more contents than a task should hold (`task_contents`) is first dealt by the
  digests of its single strings, which any number of tasks can share.

Exact copies of a text are set aside by a digest first: all their strings occur twice.

Defined cases: a null or empty text has no bytes; texts shorter than `length` lose nothing, even
where they are copies; matches never cross texts but may overlap within one; repeated rows are
copies; an empty table gives no rows; columns other than the id and the text are not read, so
their names can't clash; very long texts are cut in blocks of half a million symbols.
"""

from __future__ import annotations

from array import array
from collections.abc import Callable, Iterator
from functools import cmp_to_key
from hashlib import blake2b

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Workspace, cut, table

LENGTH, GRAM = 400, 64
WORDS, WORD_GRAM = 50, 8
TASK_CONTENTS = 20_000
#: The lowest bit of an anchor says what its strings are made of.
BYTES_KIND, WORDS_KIND = 0, 1
_BLOCK = 1 << 19
_BASE = 0x9E3779B97F4A7C15 | 1
_INVERSE = pow(_BASE, -1, 1 << 64)
_MIX = (np.uint64(0xFF51AFD7ED558CCD), np.uint64(0xC4CEB9FE1A85EC53))
_GAPS = np.isin(np.arange(256), [0x20, *range(0x09, 0x0E)])
_powers: dict[str, np.ndarray] = {}


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """The first n powers of the base and of its inverse, modulo 2^64."""
    if not _powers or len(_powers["up"]) < n:
        size = max(n, 4096, 2 * len(_powers.get("up", ())))
        for name, base in (("up", _BASE), ("down", _INVERSE)):
            steps = np.full(size, base, dtype=np.uint64)
            steps[0] = 1
            _powers[name] = np.cumprod(steps, dtype=np.uint64)
    return _powers["up"][:n], _powers["down"][:n]


def prefix_hashes(symbols: np.ndarray) -> np.ndarray:
    up, _ = powers(len(symbols) + 1)
    return np.concatenate([np.zeros(1, dtype=np.uint64), np.cumsum((symbols.astype(np.uint64) + np.uint64(1)) * up[: len(symbols)], dtype=np.uint64)])


def window_hashes(prefix: np.ndarray, size: int) -> np.ndarray:
    """The polynomial hash of each string of `size` symbols, whatever its place."""
    n = len(prefix) - size
    _, down = powers(max(n, 1))
    return (prefix[size:] - prefix[:n]) * down[:n]


def spread(h: np.ndarray) -> np.ndarray:
    """A bijection that lets every bit depend on every other."""
    h = (h ^ (h >> np.uint64(31))) * _MIX[0]
    h = (h ^ (h >> np.uint64(29))) * _MIX[1]
    return h ^ (h >> np.uint64(32))


def sliding_least(values: np.ndarray, width: int) -> np.ndarray:
    """The least of each `width` neighbours."""
    n = len(values)
    padded = np.concatenate([values, np.full(-n % width, np.iinfo(values.dtype).max, dtype=values.dtype)]).reshape(-1, width)
    ahead = np.minimum.accumulate(padded, axis=1).reshape(-1)
    behind = np.minimum.accumulate(padded[:, ::-1], axis=1)[:, ::-1].reshape(-1)
    return np.minimum(behind[: n - width + 1], ahead[width - 1 : n])


def word_places(data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where words start and end."""
    edges = np.flatnonzero(np.diff(np.concatenate([[True], _GAPS[data], [True]]).view(np.int8)))
    return edges[::2], edges[1::2]


def word_symbols(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each word."""
    out = np.empty(len(starts), dtype=np.uint64)
    at = 0
    while at < len(starts):
        low = starts[at]
        to = max(at + 1, int(np.searchsorted(ends, low + _BLOCK, "right")))
        if ends[at] - low > _BLOCK:
            out[at] = int.from_bytes(blake2b(data[low : ends[at]].tobytes(), digest_size=8).digest(), "little")
        else:
            prefix = prefix_hashes(data[low : ends[to - 1]])
            _, down = powers(len(prefix))
            out[at:to] = spread((prefix[ends[at:to] - low] - prefix[starts[at:to] - low]) * down[starts[at:to] - low])
        at = to
    return out


def anchored_runs(symbols: np.ndarray, firsts: np.ndarray, stops: np.ndarray, length: int, gram: int, kind: int) -> list[np.ndarray]:
    """Texts that stand one after the other -> (text, anchor, its place, first and last start) of each run, places within the text."""
    found: list[tuple[np.ndarray, ...]] = []
    total = len(symbols) - length + 1
    low = np.uint64((1 << 20) - 1)
    for at in range(0, max(total, 0), _BLOCK):
        here = min(_BLOCK, total - at)
        h = spread(window_hashes(prefix_hashes(symbols[at : at + here + length - 1]), gram))
        starts = np.arange(at, at + here)
        text = np.searchsorted(firsts, starts, "right") - 1
        inside = np.flatnonzero(starts + length <= stops[text])
        if not len(inside):
            continue
        # The place fills the low bits, so that of equal grams the leftmost is the least.
        chosen = (sliding_least((h & ~low) | np.arange(len(h), dtype=np.uint64), length - gram + 1) & low).astype(np.int64)[inside]
        new = np.flatnonzero(np.concatenate([[True], (np.diff(chosen) != 0) | (np.diff(inside) > 1)]))
        end = np.concatenate([new[1:], [len(inside)]]) - 1
        of = text[inside[new]]
        base = firsts[of]
        anchor = (h[chosen[new]] & ~np.uint64(1)) | np.uint64(kind)
        found.append((of, anchor, at + chosen[new] - base, starts[inside[new]] - base, starts[inside[end]] - base))
    if not found:
        return [np.zeros(0, dtype=t) for t in (np.int64, np.uint64, np.int64, np.int64, np.int64)]
    return [np.concatenate(x) for x in zip(*found)]


class Context:
    """A run's symbols (bytes or words): `off` stand before the anchor, `strings` strings start in it."""

    __slots__ = ("right", "left", "off", "strings", "copies", "forward", "backward")

    def __init__(self, raw: bytes, off: int, strings: int, copies: int, kind: int):
        self.off, self.strings, self.copies = off, strings, copies
        whole = raw.split() if kind == WORDS_KIND else raw
        symbols = np.array([hash(w) for w in whole], dtype=np.int64).view(np.uint64) if kind == WORDS_KIND else np.frombuffer(raw, dtype=np.uint8)
        self.right, self.left = whole[off:], whole[:off][::-1]
        self.forward = array("Q", prefix_hashes(symbols[off:]).tobytes())
        self.backward = array("Q", prefix_hashes(symbols[:off][::-1]).tobytes())


def extension(x: array, y: array, a: bytes | list, b: bytes | list) -> int:
    """How far two strings agree from their starts: binary search over prefix hashes, verified by the symbols."""
    low, high = 0, min(len(x), len(y)) - 1
    if x[high] == y[high]:
        low = high
    while low < high:
        middle = (low + high + 1) // 2
        if x[middle] == y[middle]:
            low = middle
        else:
            high = middle - 1
    if a[:low] == b[:low]:
        return low
    # Two different strings with one hash: count by the symbols.
    return next(k for k in range(low) if a[k] != b[k])


def suffix_order(hashes: list[array], strings: list) -> tuple[list[int], list[int]]:
    """The order of the strings, and how far each agrees with the one before it in that order."""

    def compare(i: int, j: int) -> int:
        n = extension(hashes[i], hashes[j], strings[i], strings[j])
        a, b = strings[i][n : n + 1], strings[j][n : n + 1]
        return -1 if a < b else 1 if a > b else i - j

    order = sorted(range(len(strings)), key=cmp_to_key(compare))
    return order, [-1, *(extension(hashes[i], hashes[j], strings[i], strings[j]) for i, j in zip(order, order[1:]))]


def shared_strings(contexts: list[Context], length: int) -> list[list[tuple[int, int]]]:
    """Per context that occurs once, the ranges (symbols before the anchor, from and to) of its strings that another holds too."""
    ahead, ahead_agree = suffix_order([c.forward for c in contexts], [c.right for c in contexts])
    behind, behind_agree = suffix_order([c.backward for c in contexts], [c.left for c in contexts])
    # Between two of these numbers of symbols before the anchor, neither classes nor the contexts that hold a string change.
    edges = {e for c in contexts for e in (c.off - c.strings + 1, c.off + 1)}
    least, most = min(edges), max(edges)
    edges |= {e for e in ({length - n for n in ahead_agree} | {n + 1 for n in behind_agree}) if least < e < most}
    bounds = sorted(edges)
    out: list[list[tuple[int, int]]] = [[] for _ in contexts]
    classes = [0] * len(contexts)
    for before, end in zip(bounds, bounds[1:]):
        group = 0
        for i, n in zip(ahead, ahead_agree):
            group += n < length - before
            classes[i] = group
        group = 0
        pairs: dict[tuple[int, int], list[int]] = {}
        for i, n in zip(behind, behind_agree):
            group += n < before
            c = contexts[i]
            if c.off - c.strings < before <= c.off:
                pairs.setdefault((group, classes[i]), []).append(i)
        for members in pairs.values():
            if len(members) > 1:
                for i in members:
                    if contexts[i].copies == 1:
                        out[i].append((before, end - 1))
    return out


def _units(data: bytes) -> tuple[np.ndarray, np.ndarray]:
    return word_places(np.frombuffer(data, dtype=np.uint8))


def _runs_of_texts(sizes: tuple[tuple[int, int], ...], brief: bool):
    """(key, text) -> runs; brief: their anchors and contents alone."""

    def of_block(keys: list[bytes], texts: list[bytes]) -> pa.RecordBatch | None:
        whole = b" ".join(texts)
        data = np.frombuffer(whole, dtype=np.uint8)
        lengths = np.array([len(t) for t in texts])
        stops = np.cumsum(lengths + 1) - 1
        firsts = stops - lengths
        a, b = word_places(data)
        parts = [
            (anchored_runs(data, firsts, stops, *sizes[0], BYTES_KIND), firsts, None),
            (anchored_runs(word_symbols(data, a, b), w := np.searchsorted(a, firsts), np.searchsorted(a, stops), *sizes[1], WORDS_KIND), w, (a, b)),
        ]
        rows, digests = [], []
        for (of, anchor, place, first, last), base, words in parts:
            if not len(of):
                continue
            lo, hi = base[of] + first, base[of] + last + (sizes[0][0] if words is None else sizes[1][0])
            if words is not None:
                lo, hi = words[0][lo], words[1][hi - 1]
            # The place of the anchor belongs to the content.
            digests += [blake2b(whole[x:y], digest_size=16, salt=z.to_bytes(16, "little")).digest() for x, y, z in zip(lo.tolist(), hi.tolist(), (place - first).tolist())]
            rows.append((of, anchor.view(np.int64), place, first, last))
        if not rows:
            return None
        of, anchor, place, first, last = (np.concatenate(x) for x in zip(*rows))
        content = np.frombuffer(b"".join(digests), dtype=np.int64).reshape(-1, 2)
        columns = {"h": pa.array(anchor), "c1": pa.array(content[:, 0].copy()), "c2": pa.array(content[:, 1].copy())}
        if not brief:
            columns = {"key": pa.array(keys, pa.binary()).take(pa.array(of))} | columns | {n: pa.array(v.astype(np.int32)) for n, v in (("pos", place), ("lo", first), ("hi", last))}
        return pa.RecordBatch.from_pydict(columns)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keys: list[bytes] = []
            texts: list[bytes] = []
            held = 0
            for k in range(batch.num_rows):
                raw = batch.column(1)[k].as_py()
                if keys and held + len(raw) > _BLOCK:
                    if (made := of_block(keys, texts)) is not None:
                        yield made
                    keys, texts, held = [], [], 0
                keys.append(batch.column(0)[k].as_py())
                texts.append(raw)
                held += len(raw)
            if keys and (made := of_block(keys, texts)) is not None:
                yield made

    return run


def _slices(raw: bytes, wanted: list[dict], sizes: tuple[tuple[int, int], ...]) -> Iterator[bytes]:
    """The bytes of each run."""
    words = None
    for w in wanted:
        kind = w["h"] & 1
        lo, hi = w["lo"], w["hi"] + sizes[kind][0]
        if kind == WORDS_KIND:
            words = words or _units(raw)
            lo, hi = words[0][lo], words[1][hi - 1]
        yield raw[lo:hi]


def _contexts_of_texts(sizes: tuple[tuple[int, int], ...]):
    """(text, runs to cut out) -> a row with the bytes of each run."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 64):
                rows = []
                for raw, wanted in zip(batch.column(0).slice(at, 64).to_pylist(), batch.column(1).slice(at, 64).to_pylist()):
                    rows += [(w["h"], w["c1"], w["c2"], w["copies"], w["pos"] - w["lo"], w["hi"] - w["lo"] + 1, part) for w, part in zip(wanted, _slices(raw, wanted, sizes))]
                if rows:
                    kinds = [pa.int64()] * 4 + [pa.int32()] * 2 + [pa.binary()]
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), kinds)], names=["h", "c1", "c2", "copies", "off", "strings", "raw"])

    return run


def _compare_groups(sizes: tuple[tuple[int, int], ...]):
    """Rows sorted by h -> (h, c1, c2, first, last) in symbols before the anchor; a group is held whole, and bounded."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        group: list[tuple] = []
        out: list[tuple] = []

        def close() -> None:
            if len(group) > 1:
                kind = group[0][0] & 1
                found = shared_strings([Context(r[6], r[4], r[5], r[3], kind) for r in group], sizes[kind][0])
                for r, ranges in zip(group, found):
                    out.extend((*r[:3], a, b) for a, b in joined(ranges))

        def made() -> pa.RecordBatch:
            cols = list(zip(*out)) if out else [[]] * 5
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, [pa.int64()] * 3 + [pa.int32()] * 2)], names=["h", "c1", "c2", "first", "last"])

        for batch in batches:
            for at in range(0, batch.num_rows, 1024):
                for row in zip(*(batch.column(k).slice(at, 1024).to_pylist() for k in range(7))):
                    if group and group[0][0] != row[0]:
                        close()
                        group.clear()
                    group.append(row)
                if len(out) > 10_000:
                    yield made()
                    out.clear()
        close()
        yield made()

    return run


def joined(ranges: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Ranges with both ends in them, overlapping and neighbouring ones as one."""
    out: list[tuple[int, int]] = []
    for a, b in sorted(ranges):
        if out and a <= out[-1][1] + 1:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


def _strings_of_contexts(sizes: tuple[tuple[int, int], ...]):
    """Contexts -> a row with the digest of each of their strings."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 64):
                rows, digests = [], []
                for h, c1, c2, _, off, strings, raw in zip(*(batch.column(k).slice(at, 64).to_pylist() for k in range(7))):
                    words = raw.split() if h & 1 else None
                    size = sizes[h & 1][0]
                    rows += [(h, c1, c2, off - s) for s in range(strings)]
                    digests += [blake2b(raw[s : s + size] if words is None else b" ".join(words[s : s + size]), digest_size=16, person=b"words" if words else b"").digest() for s in range(strings)]
                if rows:
                    content = np.frombuffer(b"".join(digests), dtype=np.int64).reshape(-1, 2)
                    cols = [pa.array(c, t) for c, t in zip(zip(*rows), [pa.int64()] * 3 + [pa.int32()])]
                    yield pa.RecordBatch.from_arrays([*cols, pa.array(content[:, 0].copy()), pa.array(content[:, 1].copy())], names=["h", "c1", "c2", "place", "w1", "w2"])

    return run


def _cut_out(sizes: tuple[tuple[int, int], ...]):
    """(key, copies, text, ranges of starts) -> the bytes that stay, and how many words are repeated."""
    length, words = sizes[0][0], sizes[1][0]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 64):
                rows = []
                for key, copies, raw, marks in zip(*(batch.column(k).slice(at, 64).to_pylist() for k in range(4))):
                    n = len(raw)
                    starts: tuple[list, list] = ([], [])
                    for m in marks or ():
                        starts[m["kind"]].append((m["first"], m["last"]))
                    if copies > 1:
                        n_words = len(_units(raw)[0])
                        starts = ([(0, n - length)] if n >= length else [], [(0, n_words - words)] if n_words >= words else [])
                    spans = joined([(a, b + length - 1) for a, b in starts[0]])
                    again = sum(b - a + 1 for a, b in joined([(a, b + words - 1) for a, b in starts[1]]))
                    kept, done = [], 0
                    for a, b in spans:
                        kept.append(raw[done:a])
                        done = b + 1
                    kept.append(raw[done:])
                    rows.append((key, n, sum(b - a + 1 for a, b in spans), len(spans), b"".join(kept), [[a, b + 1] for a, b in spans], again))
                cols = list(zip(*rows)) if rows else [[]] * 7
                kinds = [pa.binary(), pa.int64(), pa.int64(), pa.int64(), pa.binary(), pa.list_(pa.list_(pa.int64())), pa.int64()]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds)], names=["key", "n_bytes", "n_removed", "n_spans", "kept", "spans", "n_repeated_words"])

    return run


def distinct_texts(keyed: DataFrame, name: str, folder: str) -> DataFrame:
    """(key, copies, text), one row for each text, stored by key so that later joins on it move no text."""
    spark = keyed.sparkSession
    texts = keyed.groupBy("key").agg(F.count(F.lit(1)).alias("copies"), F.first("text").alias("text"))
    buckets = min(int(spark.conf.get("spark.sql.shuffle.partitions")), 100_000)
    texts.write.format("parquet").option("compression", "zstd").option("path", folder).bucketBy(buckets, "key").saveAsTable(name)
    return spark.table(name)


def remove_repeats(
    df: DataFrame, id_col: str = "doc_id", text_col: str = "text", length: int = LENGTH, gram: int = GRAM, words: int = WORDS, word_gram: int = WORD_GRAM,
    task_contents: int = TASK_CONTENTS, finish: Callable[[DataFrame], DataFrame] = lambda done: done,
) -> tuple[DataFrame, DataFrame]:
    """(id, key) of each row, and per key what `finish` makes of n_bytes, n_removed, n_spans, kept (bytes), spans (from, to) and n_repeated_words.

    The second is written to the shared checkpoint folder; the stored texts go when it is there.
    """
    sizes = ((length, gram), (words, word_gram))
    keyed = df.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col).cast("binary"), F.lit(b"")).alias("text"))
    keyed = keyed.withColumn("key", F.substring(F.unhex(F.sha2("text", 256)), 1, 16))
    with Workspace(df.sparkSession, "repeats") as space:
        try:
            texts = distinct_texts(keyed, space.name, f"{space.folder}/texts")
            done = cut(finish(_repeats_removed(texts, sizes, task_contents, space.stored)))
        finally:
            df.sparkSession.sql(f"DROP TABLE IF EXISTS {space.name}")
    return keyed.select("doc_id", "key"), done


def _repeats_removed(texts: DataFrame, sizes: tuple[tuple[int, int], ...], task_contents: int, stored: Callable[[DataFrame], DataFrame]) -> DataFrame:
    content = ["h", "c1", "c2"]
    # An anchor of many rows is added up before the exchange.  The sums are written first, so that the join
    # stands right on two exchanges, where Spark can split an anchor that very many texts share.
    brief = texts.select("key", "text").mapInArrow(_runs_of_texts(sizes, True), "h long, c1 long, c2 long")
    differ = (F.min("c1") != F.max("c1")) | (F.min("c2") != F.max("c2"))
    twice = stored(brief.groupBy("h").agg(F.count(F.lit(1)).alias("n"), differ.alias("mixed")).where("n > 1").select("h", "mixed"))
    runs = texts.select("key", "text").mapInArrow(_runs_of_texts(sizes, False), "key binary, h long, c1 long, c2 long, pos int, lo int, hi int")
    again = stored(runs.join(twice, "h"))
    contents = stored(again.where("mixed").groupBy(content).agg(F.count(F.lit(1)).alias("copies"), F.min(F.struct("key", "pos", "lo", "hi")).alias("at")))
    held = stored(contents.groupBy("h").agg(F.count(F.lit(1)).alias("contents"), F.min("copies").alias("least")).where("least = 1 AND contents > 1"))
    contents = stored(contents.join(held, "h").select(*content, "copies", "contents", "at.*"))
    asked = contents.groupBy("key").agg(F.collect_list(F.struct(*content, "copies", "pos", "lo", "hi", "contents")).alias("wanted"))

    def cut_contexts(few: bool) -> DataFrame:
        part = F.filter("wanted", lambda w: (w["contents"] <= task_contents) if few else (w["contents"] > task_contents))
        chosen = asked.select("key", part.alias("wanted")).where(F.size("wanted") > 0)
        return texts.join(chosen, "key").select("text", "wanted").mapInArrow(_contexts_of_texts(sizes), "h long, c1 long, c2 long, copies long, off int, strings int, raw binary")

    found = cut_contexts(True).repartition("h").sortWithinPartitions(*content).mapInArrow(_compare_groups(sizes), "h long, c1 long, c2 long, first int, last int")
    if contents.where(F.col("contents") > task_contents).limit(1).count():
        strings = cut_contexts(False).mapInArrow(_strings_of_contexts(sizes), "h long, c1 long, c2 long, place int, w1 long, w2 long")
        repeated = strings.groupBy("w1", "w2").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("w1", "w2")
        found = found.union(strings.join(repeated, ["w1", "w2"]).select(*content, F.col("place").alias("first"), F.col("place").alias("last")))
    ranges = found.groupBy(content).agg(F.collect_list(F.struct("first", "last")).alias("ranges"))
    kind = F.col("h").bitwiseAND(1).cast("int").alias("kind")
    plain = again.where("NOT mixed").select("key", kind, F.col("lo").alias("first"), F.col("hi").alias("last"))
    # One join on two exchanges, so that a content of very many texts can be split here too.
    verdicts = stored(contents.select(*content, "copies").join(ranges, content, "left"))
    mixed = again.where("mixed").join(verdicts, content, "left")
    # Without a row in `contents` every content of the anchor occurs twice or more.
    whole = mixed.where("copies IS NULL OR copies > 1").select("key", kind, "lo", "hi")
    parts = mixed.where("copies = 1").select("key", kind, "pos", F.explode("ranges").alias("r")).select("key", "kind", (F.col("pos") - F.col("r.last")).alias("first"), (F.col("pos") - F.col("r.first")).alias("last"))
    marks = plain.union(whole).union(parts).groupBy("key").agg(F.collect_list(F.struct("kind", "first", "last")).alias("marks"))
    done = texts.join(marks, "key", "left").select("key", "copies", "text", "marks")
    return done.mapInArrow(_cut_out(sizes), "key binary, n_bytes long, n_removed long, n_spans long, kept binary, spans array<array<long>>, n_repeated_words long")


def op9_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What repeated strings of 400 bytes take from each text; n_repeated_words: words that strings of 50 words cover which stand anywhere else too."""

    def digests(done: DataFrame) -> DataFrame:
        return done.select("key", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"), "n_repeated_words")

    rows, done = remove_repeats(table(spark, sf_dir, "documents").select("doc_id", "text"), finish=digests)
    return rows.join(done, "key").select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "n_repeated_words")
