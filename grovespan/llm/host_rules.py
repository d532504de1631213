"""Document rules, and the verdict of a host from the failures of its documents.

A document fails by its own counts (too few words, too many words inside repeated
five-word windows).  Failures are summed by host, a host's rate is drawn towards the
mean of all documents by a beta prior fitted to the hosts, and a host whose own and shrunk
rates both pass `max_rate` loses all its documents.

Defined cases: a null text has no words (it fails); a null host is a host of its own;
repeated rows are judged and counted each; an empty table gives no rows; very long texts are
read whole; bytes that are no UTF-8 count as one character for each broken sequence; the names
of added columns get a suffix where the input bears them.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import cut, fresh, map_texts, table

# Fixed values of the rules.
MIN_WORDS = 10
MAX_REPEAT_PERCENT = 20
WINDOW = 5
SYMBOLS = b"#*$%&|<>"
SPACE_BYTES = b" \t\n\x0b\x0c\r"

STATS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")


def repeated_words(words: list[bytes]) -> int:
    """Words in five-word windows that stand twice or more in the text, by exact ranks of windows."""
    n = len(words) - WINDOW + 1
    if n < 2:
        return 0
    ids: dict[bytes, int] = {}
    one = np.array([ids.setdefault(w, len(ids)) for w in words], dtype=np.int64)
    if len(ids) == len(words):
        return 0

    def joined(a: np.ndarray, b: np.ndarray) -> np.ndarray:
        return np.unique(a * (int(b.max()) + 1) + b, return_inverse=True)[1]

    two = joined(one[:-1], one[1:])
    if int(two.max()) + 1 == len(two):
        return 0
    four = joined(two[:-2], two[2:])
    five = joined(four[:-1], one[4:])
    twice = np.bincount(five)[five] > 1
    edge = np.zeros(len(words) + 1, dtype=np.int64)
    starts = np.flatnonzero(twice)
    np.add.at(edge, starts, 1)
    np.add.at(edge, starts + WINDOW, -1)
    return int((np.cumsum(edge[:-1]) > 0).sum())


def text_stats(raw: bytes) -> tuple[int, int, int, int, int]:
    words = raw.split()
    text = raw.decode("utf-8", "replace")
    spaces = sum(raw.count(bytes([b])) for b in SPACE_BYTES)
    lines = [x for x in raw.split(b"\n") if x.strip()]
    return (
        len(words),
        len(text) - spaces,
        sum(raw.count(bytes([b])) for b in SYMBOLS),
        len(lines) - len(set(lines)),
        repeated_words(words),
    )


def document_stats(df: DataFrame, text_col: str, keep: list[str], names: dict[str, str]) -> DataFrame:
    """Columns `keep` and the five counts of a text, under the names given."""

    def work(raw: list[bytes]) -> dict:
        rows = np.array([text_stats(x) for x in raw], dtype=np.int64).reshape(len(raw), len(STATS))
        return {names[s]: pa.array(rows[:, k]) for k, s in enumerate(STATS)}

    return map_texts(df, text_col, keep, [T.StructField(names[s], T.LongType()) for s in STATS], work)


def shrunk_hosts(failed: DataFrame, host: str, flag: str, max_rate: float) -> DataFrame:
    """Per host: host_docs, host_failed and host_bad, by the posterior mean under a beta prior.

    The prior is that of a beta-binomial model, by moments.  How much rates differ between hosts
    shows only in pairs of documents of one host: of a host's pairs, the share that fails both
    estimates its squared rate without the noise of its size.  Hosts weigh by their documents less
    one, so a host of one document says nothing of the spread, however many such hosts there are.
    With r the weighted rate and v the weighted share of failing pairs less r^2, the prior's
    strength is r(1 - r) / v - 1, held between 0 and 1e6; where rates differ no more than chance
    would have it (v not above 0), hosts are drawn wholly to the mean of all documents.  The prior only
    spares: a host whose own rate does not pass stays, also where most of the other documents fail.
    """
    hosts = failed.groupBy(host).agg(F.count(F.lit(1)).alias("host_docs"), F.sum(F.col(flag).cast("long")).alias("host_failed"))
    n, x = F.col("host_docs").cast("double"), F.col("host_failed").cast("double")
    # Five numbers reach the driver, however many hosts there are.
    docs, bad, weight, rates, pairs = (t or 0.0 for t in hosts.agg(F.sum(n), F.sum(x), F.sum(n - 1), F.sum((n - 1) * x / n), F.sum(x * (x - 1) / n)).first())
    m = bad / docs if docs else 0.0
    r = rates / weight if weight else 0.0
    v = pairs / weight - r * r if weight else 0.0
    k = min(max(r * (1 - r) / v - 1, 0.0), 1e6) if v > 0 else 1e6
    posterior = (F.col("host_failed") + m * k) / (F.col("host_docs") + k)
    return hosts.select(F.col(host).alias("host_key"), "host_docs", "host_failed", ((posterior > max_rate) & (x > max_rate * n)).alias("host_bad"))


def judge(df: DataFrame, text_col: str = "text", host_col: str = "source", keep: list[str] | None = None, max_rate: float = 0.5) -> tuple[DataFrame, dict[str, str]]:
    """`keep` (all columns by default) with the counts, base_failed, host_docs, host_failed and kept.

    Returns the frame and the names of the added columns (a name the input bears gets a suffix).
    """
    keep = list(df.columns) if keep is None else keep
    added = [*STATS, "base_failed", "host_docs", "host_failed", "kept"]
    names = {a: fresh(df, a) for a in added}
    host = fresh(df, "host")
    stats = document_stats(df.withColumn(host, F.col(host_col)), text_col, [*keep, host], names)
    words, repeats = F.col(names["n_words"]), F.col(names["n_repeat_words"])
    stats = cut(stats.withColumn(names["base_failed"], (words < MIN_WORDS) | (100 * repeats > MAX_REPEAT_PERCENT * words)))
    hosts = shrunk_hosts(stats, host, names["base_failed"], max_rate)
    # There are as many hosts as there are, so Spark's own size check decides on a broadcast.
    both = stats.join(hosts, F.col(host).eqNullSafe(F.col("host_key")), "left")
    kept = ~F.col(names["base_failed"]) & ~F.coalesce(F.col("host_bad"), F.lit(False))
    out = both.select(*keep, *(names[s] for s in STATS), names["base_failed"], F.col("host_docs").alias(names["host_docs"]), F.col("host_failed").alias(names["host_failed"]), kept.alias(names["kept"]))
    return out, names


def op8_host_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "source")
    return judge(docs, keep=["doc_id"])[0]


OP8_SQL = r"""
WITH d AS (SELECT doc_id, source, coalesce(text, '') AS t FROM documents),
w AS (
  SELECT doc_id, unnest(ws) AS word, generate_subscripts(ws, 1) AS pos
  FROM (SELECT doc_id, regexp_extract_all(t, '[^\x20\x09-\x0D]+') AS ws FROM d)
),
five AS (
  SELECT doc_id, pos, word, CASE WHEN lead(word, 4) OVER o IS NOT NULL THEN
    word || ' ' || lead(word, 1) OVER o || ' ' || lead(word, 2) OVER o || ' ' || lead(word, 3) OVER o || ' ' || lead(word, 4) OVER o END AS win
  FROM w WINDOW o AS (PARTITION BY doc_id ORDER BY pos)
),
twice AS (SELECT doc_id, win FROM five WHERE win IS NOT NULL GROUP BY doc_id, win HAVING count(*) > 1),
marked AS (
  SELECT f.doc_id, f.pos, f.word, CASE WHEN x.win IS NULL THEN 0 ELSE 1 END AS hit
  FROM five f LEFT JOIN twice x ON f.doc_id = x.doc_id AND f.win = x.win
),
covered AS (SELECT doc_id, word, max(hit) OVER (PARTITION BY doc_id ORDER BY pos ROWS BETWEEN 4 PRECEDING AND CURRENT ROW) AS inside FROM marked),
words AS (SELECT doc_id, count(*) AS n_words, CAST(sum(length(word)) AS BIGINT) AS word_chars, CAST(sum(inside) AS BIGINT) AS n_repeat_words FROM covered GROUP BY doc_id),
lines AS (
  SELECT doc_id, count(*) - count(DISTINCT line) AS n_dup_lines
  FROM (SELECT doc_id, unnest(string_split(t, chr(10))) AS line FROM d)
  WHERE regexp_matches(line, '[^\x20\x09-\x0D]') GROUP BY doc_id
),
stats AS (
  SELECT d.doc_id, d.source, coalesce(n_words, 0) AS n_words, coalesce(word_chars, 0) AS word_chars,
    CAST(length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')) AS BIGINT) AS n_symbols,
    coalesce(n_dup_lines, 0) AS n_dup_lines, coalesce(n_repeat_words, 0) AS n_repeat_words
  FROM d LEFT JOIN words USING (doc_id) LEFT JOIN lines USING (doc_id)
),
judged AS (SELECT *, n_words < 10 OR 100 * n_repeat_words > 20 * n_words AS base_failed FROM stats),
hosts AS (SELECT source, count(*) AS host_docs, CAST(sum(CAST(base_failed AS INT)) AS BIGINT) AS host_failed FROM judged GROUP BY source),
moments AS (
  SELECT sum(host_failed) / sum(host_docs) AS m, sum((host_docs - 1) * host_failed / host_docs) / nullif(sum(host_docs - 1), 0) AS r,
    sum(host_failed * (host_failed - 1) / host_docs) / nullif(sum(host_docs - 1), 0) AS both_failed FROM hosts
),
prior AS (SELECT m, CASE WHEN both_failed - r * r > 0 THEN least(greatest(r * (1 - r) / (both_failed - r * r) - 1, 0), 1e6) ELSE 1e6 END AS k FROM moments),
verdicts AS (SELECT source, host_docs, host_failed, (host_failed + m * k) / (host_docs + k) > 0.5 AND host_failed > 0.5 * host_docs AS bad FROM hosts, prior)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, host_docs, host_failed,
  NOT base_failed AND NOT bad AS kept
FROM judged JOIN verdicts ON judged.source IS NOT DISTINCT FROM verdicts.source
"""
