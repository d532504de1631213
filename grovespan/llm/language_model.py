"""Stupid-backoff scores of documents by an n-gram model of the whole corpus.

The model is relational: count tables of n-grams, parted by hash.  To keep the exchange small
the rows of a table are packed: documents are read in chunks of about two million words, and
each chunk sends its distinct n-grams of a hash range as one row (sorted hashes as differences
by byte planes, and counts).  A range adds up what all chunks sent and answers each with the
corpus counts of its own n-grams, in the order sent; a chunk joins the answers to its exploded
n-grams and sums by document.  Frequent n-grams and frequent words are added up before the
exchange, so no key is hot, and every count covers all documents.

A position is scored by the longest n-gram that the corpus holds `min_count` times or more:
alpha^(orders backed off) * count / count of its context, at last alpha^... * count / all words.
Logarithms are whole millionths, so sums do not depend on their order.

Defined cases: words are runs of no white space with A-Z lowered; a null or empty text has no
words, a score of 0 and no mean; repeated rows all count and are all scored; an empty table
gives no rows.  The input must be a stored table (or otherwise read the same twice), since
chunks are cut twice.
"""

from __future__ import annotations

import math
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import cut, table

ORDER = 3
ALPHA = 0.4
MIN_COUNT = 2
CHUNK_WORDS = 1 << 21
#: Bytes of stored input for each hash range of an order.
RANGE_BYTES = 8 << 20
MICRO = 1_000_000
_A, _B, _C = (np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xFF51AFD7ED558CCD, 0xC4CEB9FE1A85EC53))


class _Ids(dict):
    def __missing__(self, word: bytes) -> int:
        number = self[word] = len(self)
        return number


def _planes(a: np.ndarray) -> bytes:
    """Whole numbers by byte planes; planes of zeros at the top are left out."""
    n, width = len(a), a.dtype.itemsize
    by_byte = a.view(np.uint8).reshape(n, width).T
    used = next((k for k in range(width, 0, -1) if by_byte[k - 1].any()), 0) if n else 0
    return bytes([used]) + np.ascontiguousarray(by_byte[:used]).tobytes()


def _unplanes(data: bytes, n: int, kind: type) -> np.ndarray:
    width = np.dtype(kind).itemsize
    out = np.zeros((n, width), dtype=np.uint8)
    if data[0]:
        out[:, : data[0]] = np.frombuffer(data, dtype=np.uint8, offset=1).reshape(data[0], n).T
    return out.reshape(-1).view(kind)


#: Differences of hashes fill about this many bytes evenly; what stands above them packs well.
_EVEN = 5


def pack_sorted(a: np.ndarray) -> bytes:
    by_byte = np.ascontiguousarray(np.diff(a, prepend=np.uint64(0)).view(np.uint8).reshape(len(a), 8).T)
    return by_byte[:_EVEN].tobytes() + zlib.compress(by_byte[_EVEN:].tobytes(), 1)


def unpack_sorted(data: bytes, n: int) -> np.ndarray:
    out = np.empty((8, n), dtype=np.uint8)
    out[:_EVEN] = np.frombuffer(data, dtype=np.uint8, count=_EVEN * n).reshape(_EVEN, n)
    out[_EVEN:] = np.frombuffer(zlib.decompress(memoryview(data)[_EVEN * n :]), dtype=np.uint8).reshape(8 - _EVEN, n)
    return np.cumsum(np.ascontiguousarray(out.T).reshape(-1).view(np.uint64), dtype=np.uint64)


def pack_small(a: np.ndarray) -> bytes:
    """Numbers that are mostly small; counts may use all 64 bits, planes of zeros cost nothing."""
    return zlib.compress(_planes(a.astype(np.uint64)), 1)


def unpack_small(data: bytes, n: int) -> np.ndarray:
    return _unplanes(zlib.decompress(data), n, np.uint64).astype(np.int64)


def _mixed(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(33))) * _B
    h = (h ^ (h >> np.uint64(29))) * _C
    return h ^ (h >> np.uint64(32))


def ngram_hashes(words: np.ndarray, lengths: np.ndarray, order: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """For each order the positions where an n-gram of it ends and the hashes of these n-grams; none crosses documents."""
    place = np.arange(len(words)) - np.repeat(np.cumsum(lengths) - lengths, lengths)
    h = words
    for k in range(1, order + 1):
        if k > 1:
            h = np.concatenate([np.zeros(1, dtype=np.uint64), _mixed(h[:-1] * _A + words[1:] + np.uint64(k))]) if len(words) else words
        at = np.flatnonzero(place >= k - 1)
        yield at, h[at]


def _chunks(batches: Iterator[pa.RecordBatch], chunk_words: int) -> Iterator[tuple[list, np.ndarray, np.ndarray, np.ndarray]]:
    """(doc ids, lengths, local word numbers, hash of each local word) of consecutive documents."""
    docs, parts, lengths, size, ids = [], [], [], 0, _Ids()

    def closed() -> tuple:
        vocabulary = np.fromiter(map(xxhash.xxh64_intdigest, ids), dtype=np.uint64, count=len(ids))
        return docs, np.array(lengths, dtype=np.int64), np.concatenate(parts) if parts else np.zeros(0, dtype=np.uint32), vocabulary

    for batch in batches:
        for at in range(0, batch.num_rows, 256):
            part = batch.slice(at, 256)
            for doc, raw in zip(part.column(0).to_pylist(), part.column(1).to_pylist()):
                words = (raw or b"").lower().split()
                parts.append(np.fromiter(map(ids.__getitem__, words), dtype=np.uint32, count=len(words)))
                docs.append(doc)
                lengths.append(len(words))
                size += len(words)
                if size >= chunk_words:
                    yield closed()
                    docs, parts, lengths, size, ids = [], [], [], 0, _Ids()
    if docs:
        yield closed()


def _chunk_number(seq: int) -> int:
    from pyspark import TaskContext

    return TaskContext.get().partitionId() << 32 | seq


def _range_of(h: np.ndarray, ranges: int) -> np.ndarray:
    """Ranges of hashes, in the order of hashes."""
    return ((h >> np.uint64(32)) * np.uint64(ranges) >> np.uint64(32)).astype(np.int64)


PACKED = "chunk long, ngram_order int, hash_range int, n int, hashes binary, counts binary"
SEQUENCE = "chunk long, docs array<long>, lengths array<int>, words binary, vocabulary binary"


def packed_counts(texts: DataFrame, order: int, ranges: int, chunk_words: int) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for seq, (_, lengths, words, vocabulary) in enumerate(_chunks(batches, chunk_words)):
            rows: list[tuple] = []
            for k, (_, h) in enumerate(ngram_hashes(vocabulary[words], lengths, order), start=1):
                found, counts = np.unique(h, return_counts=True)
                cuts = np.searchsorted(_range_of(found, ranges), np.arange(ranges + 1))
                for r in range(ranges):
                    a, b = cuts[r], cuts[r + 1]
                    if a < b:
                        rows.append((_chunk_number(seq), k, r, int(b - a), pack_sorted(found[a:b]), pack_small(counts[a:b])))
            if rows:
                cols = list(zip(*rows))
                kinds = [pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.binary(), pa.binary()]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds)], names=[x.split()[0] for x in PACKED.split(", ")])

    return texts.mapInArrow(run, PACKED)


def corpus_counts(packed: DataFrame) -> DataFrame:
    """(chunk, ngram_order, hash_range, n, counts): each row of `packed` answered with counts over all chunks."""

    def add_up(group: pa.Table) -> pa.Table:
        sizes = group.column("n").to_pylist()
        hashes = np.concatenate([unpack_sorted(x, n) for x, n in zip(group.column("hashes").to_pylist(), sizes)])
        counts = np.concatenate([unpack_small(x, n) for x, n in zip(group.column("counts").to_pylist(), sizes)])
        by_hash = np.argsort(hashes, kind="stable")
        first = np.flatnonzero(np.r_[True, np.diff(hashes[by_hash]) != 0])
        totals = np.add.reduceat(counts[by_hash], first)
        answer = np.empty(len(hashes), dtype=np.int64)
        answer[by_hash] = np.repeat(totals, np.diff(np.r_[first, len(hashes)]))
        ends = np.cumsum(sizes)
        made = [pack_small(answer[e - n : e]) for e, n in zip(ends, sizes)]
        return group.select(["chunk", "ngram_order", "hash_range", "n"]).append_column("counts", pa.array(made, pa.binary()))

    return packed.groupBy("ngram_order", "hash_range").applyInArrow(add_up, "chunk long, ngram_order int, hash_range int, n int, counts binary")


def sequences(texts: DataFrame, chunk_words: int) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for seq, (docs, lengths, words, vocabulary) in enumerate(_chunks(batches, chunk_words)):
            yield pa.RecordBatch.from_arrays(
                [pa.array([_chunk_number(seq)], pa.int64()), pa.array([docs], pa.list_(pa.int64())), pa.array([lengths], pa.list_(pa.int32())), pa.array([pack_small(words)], pa.binary()), pa.array([vocabulary.tobytes()], pa.binary())],
                names=[x.split()[0] for x in SEQUENCE.split(", ")],
            )

    return texts.mapInArrow(run, SEQUENCE)


def micro_log(counts: np.ndarray) -> np.ndarray:
    """Logarithms of counts in whole millionths."""
    return np.rint(np.log(np.maximum(counts, 1)) * MICRO).astype(np.int64)


def score_chunk(lengths: np.ndarray, word_hashes: np.ndarray, totals: dict[int, np.ndarray], order: int, alpha: float, min_count: int) -> tuple[np.ndarray, np.ndarray]:
    """Per document the sum of logs, still without the number of all words, and the positions scored by each order."""
    n = len(word_hashes)
    log_alpha = round(math.log(alpha) * MICRO)
    counts = []
    for k, (at, h) in enumerate(ngram_hashes(word_hashes, lengths, order), start=1):
        full = np.zeros(n, dtype=np.int64)
        if len(at):
            full[at] = totals[k][np.unique(h, return_inverse=True)[1]]
        counts.append(full)
    place = np.arange(n) - np.repeat(np.cumsum(lengths) - lengths, lengths)
    most = np.minimum(place + 1, order)
    used = np.ones(n, dtype=np.int64)
    value = micro_log(counts[0])
    for k in range(2, order + 1):
        hit = np.flatnonzero(counts[k - 1] >= min_count)
        context = counts[k - 2][hit - 1]
        value[hit] = micro_log(counts[k - 1][hit]) - micro_log(context)
        used[hit] = k
    # A longer n-gram overrides a shorter one: it is found after it in the loop above.
    value += (most - used) * log_alpha
    starts = np.cumsum(lengths) - lengths
    sums = np.r_[0, np.cumsum(value)]
    by_order = [np.r_[0, np.cumsum(used == k)] for k in range(1, order + 1)]
    return sums[starts + lengths] - sums[starts], np.stack([c[starts + lengths] - c[starts] for c in by_order], axis=1)


def backoff_scores(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", order: int = ORDER, alpha: float = ALPHA, min_count: int = MIN_COUNT, chunk_words: int = CHUNK_WORDS, range_bytes: int = RANGE_BYTES) -> DataFrame:
    """(doc_id, n_words, hits, score_micro, mean_score) of each row of df; hits counts positions by the order that scored them."""
    texts = df.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("binary").alias("text"))
    spark = df.sparkSession
    stored = int(str(df.select(text_col)._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    if stored >= 1 << 60:  # no estimate: what Spark gives for an input that is not a stored table
        stored = texts.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    ranges = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-stored // range_bytes))
    answers = corpus_counts(packed_counts(texts, order, ranges, chunk_words))
    empty = F.lit(None)
    rows = sequences(texts, chunk_words).select("chunk", empty.cast("int").alias("ngram_order"), empty.cast("int").alias("hash_range"), empty.cast("int").alias("n"), empty.cast("binary").alias("counts"), "docs", "lengths", "words", "vocabulary")
    rows = rows.union(answers.select("chunk", "ngram_order", "hash_range", "n", "counts", empty.cast("array<long>"), empty.cast("array<int>"), empty.cast("binary"), empty.cast("binary")))

    def score(group: pa.Table) -> pa.Table:
        lists = group.to_pydict()
        own = [k for k, o in enumerate(lists["ngram_order"]) if o is None]
        if len(own) != 1:
            raise ValueError("the input read differently the second time: a chunk lacks its text")
        docs, lengths = lists["docs"][own[0]], np.array(lists["lengths"][own[0]], dtype=np.int64)
        vocabulary = np.frombuffer(lists["vocabulary"][own[0]], dtype=np.uint64)
        words = vocabulary[unpack_small(lists["words"][own[0]], int(lengths.sum()))]
        totals = {}
        for k in range(1, order + 1):
            mine = sorted((r, n, c) for o, r, n, c in zip(lists["ngram_order"], lists["hash_range"], lists["n"], lists["counts"]) if o == k)
            totals[k] = np.concatenate([np.zeros(0, dtype=np.int64), *[unpack_small(c, n) for _, n, c in mine]])
        sums, hits = score_chunk(lengths, words, totals, order, alpha, min_count)
        return pa.table({"doc_id": pa.array(docs, pa.int64()), "n_words": pa.array(lengths), "hits": pa.array(hits.tolist(), pa.list_(pa.int64())), "partial_micro": pa.array(sums)})

    partial = cut(rows.groupBy("chunk").applyInArrow(score, "doc_id long, n_words long, hits array<long>, partial_micro long"))
    all_words = partial.agg(F.sum("n_words")).first()[0] or 1
    last = int(np.rint(np.log(all_words) * MICRO))
    score_micro = F.col("partial_micro") - F.get("hits", F.lit(0)) * last
    return partial.select("doc_id", "n_words", "hits", score_micro.alias("score_micro"), F.when(F.col("n_words") > 0, score_micro / (F.col("n_words") * MICRO)).alias("mean_score"))


def op4_stupid_backoff(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = backoff_scores(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_words", *[F.get("hits", F.lit(k)).alias(f"n_by_order_{k + 1}") for k in range(ORDER)], "score_micro", "mean_score")


OP4_SQL = r"""
WITH d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws FROM documents),
w AS (SELECT doc_id, unnest(ws) AS w3, generate_subscripts(ws, 1) AS pos FROM d),
g AS (SELECT doc_id, pos, w3, lag(w3, 1) OVER o AS w2, lag(w3, 2) OVER o AS w1 FROM w WINDOW o AS (PARTITION BY doc_id ORDER BY pos)),
c1 AS (SELECT w3 AS a, count(*) AS n FROM g GROUP BY ALL),
c2 AS (SELECT w2 AS a, w3 AS b, count(*) AS n FROM g WHERE w2 IS NOT NULL GROUP BY ALL),
c3 AS (SELECT w1 AS a, w2 AS b, w3 AS c, count(*) AS n FROM g WHERE w1 IS NOT NULL GROUP BY ALL),
total AS (SELECT count(*) AS n FROM g),
x AS (
  SELECT g.doc_id, least(g.pos, 3) AS most,
    CASE WHEN c3.n >= 2 THEN 3 WHEN c2.n >= 2 THEN 2 ELSE 1 END AS used,
    CAST(CASE WHEN c3.n >= 2 THEN round_even(ln(c3.n) * 1000000, 0) - round_even(ln(e2.n) * 1000000, 0)
      WHEN c2.n >= 2 THEN round_even(ln(c2.n) * 1000000, 0) - round_even(ln(e1.n) * 1000000, 0)
      ELSE round_even(ln(c1.n) * 1000000, 0) - round_even(ln(total.n) * 1000000, 0) END AS BIGINT) AS v
  FROM g CROSS JOIN total JOIN c1 ON c1.a = g.w3 LEFT JOIN c1 e1 ON e1.a = g.w2
  LEFT JOIN c2 ON c2.a = g.w2 AND c2.b = g.w3 LEFT JOIN c2 e2 ON e2.a = g.w1 AND e2.b = g.w2
  LEFT JOIN c3 ON c3.a = g.w1 AND c3.b = g.w2 AND c3.c = g.w3
),
s AS (
  SELECT doc_id, count(*) AS n_words, CAST(sum(v + (most - used) * CAST(round_even(ln(0.4::DOUBLE) * 1000000, 0) AS BIGINT)) AS BIGINT) AS score_micro,
    count(*) FILTER (used = 1) AS n_by_order_1, count(*) FILTER (used = 2) AS n_by_order_2, count(*) FILTER (used = 3) AS n_by_order_3
  FROM x GROUP BY doc_id
)
SELECT doc_id, coalesce(n_words, 0) AS n_words, coalesce(n_by_order_1, 0) AS n_by_order_1, coalesce(n_by_order_2, 0) AS n_by_order_2,
  coalesce(n_by_order_3, 0) AS n_by_order_3, coalesce(score_micro, 0) AS score_micro, score_micro / (n_words * 1000000) AS mean_score
FROM d LEFT JOIN s USING (doc_id)
"""
