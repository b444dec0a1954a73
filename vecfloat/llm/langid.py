"""Language identification, words first.

A known word scores its log frequency in each language. An unseen word falls back to the longest of
its character n-grams that the model knows, then to shorter ones. Every word's scores are turned into
log shares of the languages, and a text's score is the softmax of their sum.

Words and n-grams are known by 64-bit hashes in sorted arrays, with their counts by language beside them
in rows of only the languages that have them, so a model is as large as what its labelled rows hold.
"""

from __future__ import annotations

import re
from collections import Counter, defaultdict
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from vecfloat.llm._chunks import by_bytes
from vecfloat.llm._stage import arrow_map, documents

_WORD = re.compile(r"[^\W\d_]+").findall
LONGEST = 5
UNKNOWN = "und"
#: Added to every frequency, in occurrences in the language with most text: a token that a language lacks is
#: unlikely there, not impossible, and equally so in all languages that lack it.
SMOOTHING = 0.1


def token_key(token: str) -> int:
    """A signed 64-bit hash."""
    return (xxhash.xxh3_64_intdigest(token.encode("utf-8", "surrogatepass")) ^ 1 << 63) - (1 << 63)


def _keys(tokens: Iterable[str]) -> np.ndarray:
    return np.fromiter(map(token_key, tokens), np.int64)


@dataclass
class Frequencies:
    """Sorted token keys, and for each the languages that have it and how often; ``total``: occurrences of all tokens by language."""

    keys: np.ndarray
    begin: np.ndarray
    lang: np.ndarray
    count: np.ndarray
    total: np.ndarray

    @classmethod
    def of(cls, key: np.ndarray, lang: np.ndarray, count: np.ndarray, languages: int) -> Frequencies:
        order = np.lexsort((lang, key))
        key, lang, count = key[order], lang[order], count[order]
        keys, first = np.unique(key, return_index=True)
        total = np.bincount(lang, count, languages) if len(lang) else np.zeros(languages)
        small = np.min_scalar_type(max(languages, 1))  # the model goes to every worker
        return cls(keys, np.append(first, len(key)).astype(np.int32), lang.astype(small), count.astype(np.int32), np.maximum(total, 1))

    def find(self, keys: np.ndarray) -> np.ndarray:
        """The place of each key, -1 where it is not known."""
        if not len(self.keys):
            return np.full(len(keys), -1)
        at = np.minimum(np.searchsorted(self.keys, keys), len(self.keys) - 1)
        return np.where(self.keys[at] == keys, at, -1)

    def shares(self, at: np.ndarray) -> np.ndarray:
        """Log of the smoothed frequency of each token in each language, less the log of its sum over languages."""
        least = SMOOTHING / self.total.max()
        logs = np.full((len(at), len(self.total)), np.log(least))
        begin = self.begin[at].astype(np.int64)
        size = self.begin[at + 1] - begin
        row = np.repeat(np.arange(len(at)), size)
        place = np.repeat(begin - (np.cumsum(size) - size), size) + np.arange(int(size.sum()))
        logs[row, self.lang[place]] = np.log(self.count[place] / self.total[self.lang[place]] + least)
        return logs - np.logaddexp.reduce(logs, axis=1, keepdims=True)


@dataclass
class LanguageModel:
    languages: list[str]
    words: Frequencies
    grams: Frequencies

    def shares(self, words: list[str]) -> np.ndarray:
        """Log shares of the languages for each word: its own, else the mean of its longest known n-grams, else none (0)."""
        at = self.words.find(_keys(words))
        out = np.zeros((len(words), len(self.languages)))
        known = at >= 0
        out[known] = self.words.shares(at[known])
        unseen = np.flatnonzero(~known)
        for n in range(LONGEST, 0, -1):
            if not len(unseen):
                break
            marked = [f"^{words[i]}$" for i in unseen]
            size = np.fromiter((max(0, len(m) - n + 1) for m in marked), np.int64, len(marked))
            found = self.grams.find(_keys(m[i : i + n] for m, s in zip(marked, size.tolist(), strict=True) for i in range(s)))
            owner = np.repeat(np.arange(len(unseen)), size)[found >= 0]
            count = np.bincount(owner, minlength=len(unseen))
            hit = np.flatnonzero(count)
            if len(hit):
                total = np.add.reduceat(self.grams.shares(found[found >= 0]), np.searchsorted(owner, hit))
                out[unseen[hit]] = total / count[hit, None]
            unseen = unseen[count == 0]
        return out


def grams_of(word: str) -> Iterator[str]:
    marked = f"^{word}$"
    for n in range(1, min(LONGEST, len(marked)) + 1):
        for i in range(len(marked) - n + 1):
            yield marked[i : i + n]


def training_rows(docs: DataFrame, per_language: int, most_rows: int, id_col: str, text: str, lang: str) -> tuple[DataFrame, list[str]]:
    """lang (its place among the sorted names), text of labelled rows, chosen by a hash of id and text, and the names.

    About ``per_language`` rows of each language, fewer where that would pass ``most_rows`` in all, but a
    dozen or so at least, so that none is missed. Every language of the labelled rows is learned; their
    names are gathered, one row for each.
    """
    rows = docs.selectExpr(f"cast(`{id_col}` as long) as doc_id", f"`{text}` as text", f"cast(`{lang}` as string) as lang").where("lang is not null and text is not null")
    counts = {r["lang"]: r["count"] for r in rows.groupBy("lang").count().collect()}
    names = sorted(counts)
    if not names:
        return rows.limit(0).select(F.lit(0).alias("lang"), "text"), []
    each = min(per_language, max(1, most_rows // len(names)))
    each += 4 * each**0.5 + 8  # by chance fewer come than expected
    wanted = docs.sparkSession.createDataFrame([(n, i, min(1.0, each / counts[n])) for i, n in enumerate(names)], "_name string, _at int, _share double")
    place = F.shiftrightunsigned(F.xxhash64("doc_id", "text"), 11).cast("double") * F.lit(2.0**-53)
    chosen = rows.join(F.broadcast(wanted), F.col("lang") == F.col("_name")).where(place < F.col("_share"))  # one row for each language
    return chosen.select(F.col("_at").alias("lang"), "text"), names


def fit(docs: DataFrame, per_language: int = 1000, most_rows: int = 8000, id_col: str = "doc_id", text: str = "text", lang: str = "lang") -> LanguageModel:
    """Learn from a sample of the labelled rows of ``docs``: every word and n-gram of theirs, whatever its count.

    ``per_language`` and ``most_rows`` bound the labelled rows that are counted, and nothing else is left
    out. Rows of null text or lang are not used; an empty table gives a model without languages.
    """

    def counted(words: dict[int, Counter]) -> Iterator[pa.RecordBatch]:
        for lang_, seen in words.items():
            grams: Counter = Counter()
            for w, c in seen.items():
                for g in grams_of(w):
                    grams[g] += c
            for is_word, table in ((True, seen), (False, grams)):
                n = len(table)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.full(n, lang_, np.int32)), pa.array(np.full(n, is_word)), pa.array(_keys(table)), pa.array(list(table.values()), pa.int64())],
                    ["lang", "is_word", "token", "n"],
                )

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words: dict[int, Counter] = defaultdict(Counter)
        for batch in batches:
            for lang_, t in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                words[lang_].update(_WORD(t.lower()))
            if sum(map(len, words.values())) > 200_000:
                yield from counted(words)
                words.clear()
        yield from counted(words)

    rows, names = training_rows(docs, per_language, most_rows, id_col, text, lang)
    if not names:
        none = np.zeros(0, np.int64)
        return LanguageModel([], *(Frequencies.of(none, none, none, 0) for _ in range(2)))
    sums = arrow_map(rows, count, "lang int, is_word boolean, token long, n long").groupBy("is_word", "token", "lang").agg(F.sum("n").alias("n")).toArrow()
    is_word = np.asarray(sums.column("is_word"))
    columns = [sums.column(c).to_numpy() for c in ("token", "lang", "n")]
    return LanguageModel(names, *(Frequencies.of(*(c[which] for c in columns), len(names)) for which in (is_word, ~is_word)))


class Scorer:
    """Scores of texts; rows of words met before are remembered, up to a bound of numbers."""

    def __init__(self, model: LanguageModel, most_numbers: int = 1_500_000):
        self.model, self.limit = model, max(1, most_numbers // max(1, len(model.languages)))
        self._start()

    def _start(self) -> None:
        self.rows: dict[str, int] = {}
        self.table = np.zeros((1024, len(self.model.languages)), np.float32)

    def _learn(self, words: list[str]) -> None:
        have, need = len(self.rows), len(self.rows) + len(words)
        if need > len(self.table):
            self.table = np.concatenate((self.table, np.zeros((max(need, len(self.table)) , self.table.shape[1]), np.float32)))
        self.table[have:need] = self.model.shares(words)
        self.rows.update(zip(words, range(have, need), strict=True))

    def __call__(self, texts: list[str | None]) -> list[tuple[str, float]]:
        """(language, score) of each text."""
        counted = [Counter(_WORD(t.lower())) if t else Counter() for t in texts]
        if not self.model.languages:
            return [(UNKNOWN, 0.0)] * len(texts)
        if len(self.rows) > self.limit:
            self._start()
        new = list(dict.fromkeys(w for words in counted for w in words if w not in self.rows))
        for start in range(0, len(new), 20_000):
            self._learn(new[start : start + 20_000])
        out = []
        for words in counted:
            if not words or not any(c.isalpha() for w in words for c in w):
                out.append((UNKNOWN, 0.0))
                continue
            at = np.fromiter(map(self.rows.__getitem__, words), np.int64, len(words))
            total = np.fromiter(words.values(), np.float64, len(words)) @ self.table[at]
            share = np.exp(total - np.logaddexp.reduce(total))
            best = int(np.argmax(share))
            out.append((self.model.languages[best], float(min(1.0, share[best]))))
        return out


def predicted(docs: DataFrame, model: LanguageModel, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, lang_pred, score for each row of ``docs``.

    ``und`` with score 0 where the text is null or has no letters, or nothing was learned. Ties go to
    the language that sorts first. Repeated rows give repeated rows; extra columns are left out; an
    empty table gives an empty result.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)  # bounded by the labelled rows of fit

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        score = Scorer(shared.value)
        for batch in batches:
            keys, texts = batch.column(0), [t or "" for t in batch.column(1).to_pylist()]
            for part in by_bytes(texts):
                out = score(texts[part])
                yield pa.RecordBatch.from_arrays([keys[part], pa.array([x[0] for x in out], pa.string()), pa.array([x[1] for x in out], pa.float64())], ["doc_id", "lang_pred", "score"])

    return arrow_map(docs.selectExpr(f"cast(`{id_col}` as long) as doc_id", f"`{text}` as text"), run, "doc_id long, lang_pred string, score double")


def in_a_language(docs: DataFrame, model: LanguageModel, min_score: float = 0.5) -> DataFrame:
    """``docs`` with all its columns, without the rows whose language is unknown or scores under ``min_score``.

    So null texts and texts without letters go, and all rows where nothing was learned. Repeated rows are
    judged alike; an empty table gives an empty one.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)
    place = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        score = Scorer(shared.value)
        for batch in batches:
            keep = [p[0] != UNKNOWN and p[1] >= min_score for p in score(batch.column(place).to_pylist())]
            yield batch.filter(pa.array(keep, pa.bool_()))

    return arrow_map(docs, run, docs.schema)


def held_out(id_col: str = "doc_id"):
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % 5 == 0, F.lit(False))


def fit_on_documents(docs: DataFrame) -> LanguageModel:
    return fit(docs.where(F.col("doc_id").isNotNull() & ~held_out()))


def op3(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``predicted`` for all documents, fitted on those that are not held out; nulls, repeats and empty tables as there."""
    docs = documents(spark, sf_dir)
    return predicted(docs, fit_on_documents(docs)).select("doc_id", held_out().alias("held_out"), "lang_pred", "score")
