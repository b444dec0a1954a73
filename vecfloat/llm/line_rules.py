"""Quality rules: statistics of each text, and the frequency of its lines across documents.

Lines are normalised and hashed, and a line is counted once for each document of its host that has it.
Lines above the limit are removed, and a document that is depleted by that is rejected, as is one that
fails the base rules. Exact copies are documents of their own, as the rule counts documents; with
``count_texts`` a group of them counts as one, for tables that no deduplication went over before.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from vecfloat.llm._chunks import by_bytes
from vecfloat.llm._stage import arrow_map, documents, settled, stage
from vecfloat.llm._words import WHITE, window_hashes, word_hashes

SYMBOLS = "#*$%&|<>"


def repeated_words(h: np.ndarray, window: int = 5) -> int:
    """Words that lie in a window of so many words found twice or more."""
    if len(h) <= window:
        return 0
    x = window_hashes(h, window)
    order = np.argsort(x, kind="stable")
    s = x[order]
    twin = s[1:] == s[:-1]
    again = np.zeros(len(x), bool)
    again[order[1:][twin]] = True
    again[order[:-1][twin]] = True
    cover = np.zeros(len(h) + 1, np.int32)
    at = np.flatnonzero(again)
    np.add.at(cover, at, 1)
    np.add.at(cover, at + window, -1)
    return int((np.cumsum(cover) > 0).sum())


def line_key(line: str) -> bytes:
    """128-bit hash of a line, ASCII letters lower-cased and runs of white space made one space."""
    return xxhash.xxh3_128_digest(b" ".join(line.encode().lower().split()))


def text_statistics(text: str) -> tuple:
    """n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, lines as (key, words in all its places)."""
    h = word_hashes(text.encode())
    lines: dict[bytes, int] = {}
    seen: set[str] = set()
    dup = 0
    for line in text.split("\n"):
        words = len(line.encode().split())
        if not words:
            continue
        if line in seen:
            dup += 1
        seen.add(line)
        key = line_key(line)
        lines[key] = lines.get(key, 0) + words
    chars = len(text) - sum(map(text.count, WHITE))
    return len(h), chars, sum(map(text.count, SYMBOLS)), dup, repeated_words(h), lines


_FIELDS = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]


def document_statistics(docs: DataFrame, id_col: str = "doc_id", host: str = "source", text: str = "text") -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [t or "" for t in batch.column(2).to_pylist()]
            for part in by_bytes(texts):
                rows = [text_statistics(t) for t in texts[part]]
                digests = [xxhash.xxh3_128_digest(t.encode()) for t in texts[part]]
                keys = pa.array([list(r[5].keys()) for r in rows], pa.list_(pa.binary()))
                words = pa.array([list(r[5].values()) for r in rows], pa.list_(pa.int64()))
                stats = [pa.array([r[i] for r in rows], pa.int64()) for i in range(5)]
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0)[part], batch.column(1)[part], *stats, pa.array(digests, pa.binary()), keys, words],
                    ["doc_id", "host", *_FIELDS, "digest", "line_keys", "line_words"],
                )

    schema = "doc_id long, host string, " + ", ".join(f"{f} long" for f in _FIELDS) + ", digest binary, line_keys array<binary>, line_words array<bigint>"
    rows = docs.selectExpr(f"cast(`{id_col}` as long) as doc_id", f"cast(`{host}` as string) as host", f"`{text}` as text")
    return arrow_map(rows, run, schema).withColumn("row", F.monotonically_increasing_id())


def _common(lines: DataFrame, max_documents: int, count_texts: bool) -> DataFrame:
    """_host, _key of lines (host, key, digest; one row for each row and line) above the limit.

    Documents are counted by partial sums in each task, so a line that every document has costs one row a task.
    """
    if count_texts:
        lines = lines.select("host", "key", "digest").distinct()
    count = lines.groupBy("host", "key").agg(F.count(F.lit(1)).alias("documents")).where(F.col("documents") > max_documents)
    return stage(count.select(F.col("host").alias("_host"), F.col("key").alias("_key")), "line-common")


def quality_verdicts(
    docs: DataFrame, max_documents: int = 30, min_words: int = 10, max_repeat_percent: int = 20, min_left: float = 0.3, count_texts: bool = False, **columns
) -> DataFrame:
    """One row per row of ``docs``: doc_id, the statistics, base_failed, removed_words, kept.

    A line is removed when more than ``max_documents`` documents of its host have it; a document is
    depleted when fewer than ``min_words`` words or less than ``min_left`` of its words are left. A
    null text counts as empty and fails for want of words; a null host is a host of its own. Repeated
    rows are a document each and get the same verdict; extra columns are left out; an empty table gives
    an empty result.
    """
    stats = stage(document_statistics(docs, **columns), "line-statistics")
    each = stats.select("row", "host", "digest", F.explode(F.arrays_zip("line_keys", "line_words")).alias("line"))
    lines = each.select("row", "host", "digest", F.col("line.line_keys").alias("key"), F.col("line.line_words").alias("words"))
    common = _common(lines, max_documents, count_texts)
    hit = lines.hint("merge").join(common, (F.col("key") == F.col("_key")) & F.col("host").eqNullSafe(F.col("_host")), "left_semi")
    removed = stage(hit.groupBy("row").agg(F.sum("words").alias("removed_words")), "line-removed")
    out = stats.drop("host", "digest", "line_keys", "line_words").hint("merge").join(removed, "row", "left")
    gone = F.coalesce("removed_words", F.lit(0))
    failed = (F.col("n_words") < min_words) | (100 * F.col("n_repeat_words") > max_repeat_percent * F.col("n_words"))
    left = F.col("n_words") - gone
    return out.select(
        "doc_id",
        *_FIELDS,
        failed.alias("base_failed"),
        gone.alias("removed_words"),
        (~failed & ((gone == 0) | ((left >= min_words) & (left >= F.col("n_words") * min_left)))).alias("kept"),
    )


def common_lines_removed(docs: DataFrame, max_documents: int = 30, count_texts: bool = False, id_col: str = "doc_id", host: str = "source", text: str = "text") -> DataFrame:
    """doc_id, host and the text without the lines above the limit, for each row of ``docs``.

    A null text counts as empty; a null host is a host of its own; repeated rows are a document each; extra
    columns are left out; an empty table gives an empty result.
    """
    rows = docs.selectExpr(f"cast(`{id_col}` as long) as doc_id", f"cast(`{host}` as string) as host", f"coalesce(`{text}`, '') as text")
    rows = stage(rows.withColumn("row", F.monotonically_increasing_id()), "line-rows")

    @F.pandas_udf("array<binary>")
    def keys(texts: pd.Series) -> pd.Series:
        return texts.map(lambda t: [line_key(x) for x in t.split("\n")])

    lines = rows.select("row", "doc_id", "host", F.posexplode(F.arrays_zip(F.split("text", "\n", -1).alias("line"), keys("text").alias("key"))).alias("at", "x"))
    lines = stage(lines.select("row", "doc_id", "host", "at", "x.line", "x.key"), "line-lines")
    worded = lines.where(F.length(F.btrim("line", F.lit(WHITE))) > 0)
    if count_texts:
        worded = worded.join(rows.select("row", F.sha2("text", 256).alias("digest")), "row").select("host", "key", "digest")
    else:
        worded = worded.select("row", "host", "key").distinct()
    common = _common(worded, max_documents, count_texts)
    left = lines.hint("merge").join(common, (F.col("key") == F.col("_key")) & F.col("host").eqNullSafe(F.col("_host")), "left_anti")
    kept = left.groupBy("row").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("at", "line"))), lambda x: x["line"]), "\n").alias("text"))
    return rows.drop("text").hint("merge").join(kept, "row", "left").select("doc_id", "host", F.coalesce("text", F.lit("")).alias("text"))


def op5(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``quality_verdicts`` on all documents; nulls, repeats and empty tables as there."""
    return settled(spark, lambda: quality_verdicts(documents(spark, sf_dir)), "line-verdicts")


OP5_SQL = r"""
WITH d AS (
  SELECT doc_id, coalesce(source, '') || '|' || (source IS NULL) AS host, coalesce(text, '') AS t,
         regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents
), win AS (
  SELECT doc_id, i, w[i:i + 4] AS five FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 3, 1))) AS i FROM d)
), again AS (
  SELECT doc_id, unnest(range(i, i + 5)) AS p FROM (SELECT *, count(*) OVER (PARTITION BY doc_id, five) AS c FROM win) WHERE c > 1
), repeats AS (SELECT doc_id, count(DISTINCT p) AS n FROM again GROUP BY doc_id),
lines AS (
  SELECT doc_id, host, t, line, pos,
         regexp_extract_all(translate(line, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS words
  FROM (SELECT doc_id, host, t, unnest(string_split(t, chr(10))) AS line, generate_subscripts(string_split(t, chr(10)), 1) AS pos FROM d)
), worded AS (SELECT * FROM lines WHERE len(words) > 0),
dups AS (SELECT doc_id, count(*) AS n FROM (SELECT doc_id, row_number() OVER (PARTITION BY doc_id, line ORDER BY pos) AS k FROM worded) WHERE k > 1 GROUP BY doc_id),
common AS (SELECT host, words FROM worded GROUP BY host, words HAVING count(DISTINCT doc_id) > 30),
removed AS (SELECT doc_id, sum(len(words))::BIGINT AS n FROM worded JOIN common USING (host, words) GROUP BY doc_id),
base AS (
  SELECT doc_id, len(w) AS n_words, coalesce(list_sum(list_transform(w, lambda x: length(x))), 0)::BIGINT AS word_chars,
         len(regexp_extract_all(t, '[#*$%&|<>]')) AS n_symbols,
         coalesce(dups.n, 0) AS n_dup_lines, coalesce(repeats.n, 0) AS n_repeat_words, coalesce(removed.n, 0) AS removed_words
  FROM d LEFT JOIN dups USING (doc_id) LEFT JOIN repeats USING (doc_id) LEFT JOIN removed USING (doc_id)
)
SELECT *, n_words < 10 OR 100 * n_repeat_words > 20 * n_words AS base_failed,
       NOT (n_words < 10 OR 100 * n_repeat_words > 20 * n_words)
       AND (removed_words = 0 OR (n_words - removed_words >= 10 AND n_words - removed_words >= n_words * 0.3)) AS kept
FROM base
"""
