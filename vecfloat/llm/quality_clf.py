"""Quality classifier: hashed word and character n-gram vectors, averaged for each text.

Words are hashed to one half of the buckets, their n-grams of three and four characters to the other, and a
word equal to the one before adds the last bucket. A text's vector is the mean over all of them; a softmax
of it gives the classes. Vectors and weights are trained together by stochastic gradient descent in numpy.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from operator import eq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from vecfloat.llm._chunks import by_bytes
from vecfloat.llm._stage import arrow_map, documents
from vecfloat.llm._words import M1, mixed


@dataclass(frozen=True)
class ClassifierConfig:
    """``most_docs`` labelled ids at most are fitted, whole texts of any length; only their features, at most
    ``buckets`` numbers a text, reach the driver."""

    buckets: int = 1 << 16
    width: int = 16
    most_docs: int = 2000
    epochs: int = 8
    rate: float = 0.5
    seed: int = 11


@dataclass
class Classifier:
    vectors: np.ndarray
    weights: np.ndarray
    bias: np.ndarray


def word_features(words: list[str], buckets: int) -> tuple[np.ndarray, np.ndarray]:
    """Bucket ids of all words in a row, and where each word's begin: three for each place of its marked form that starts an n-gram."""
    marked = "".join([f"<{w}>" for w in words])
    points = np.frombuffer(marked.encode("utf-32-le", "surrogatepass"), "<u4").astype(np.uint64)
    size = np.fromiter(map(len, words), np.int64, len(words)) + 2
    begin = np.cumsum(size) - size
    place = np.arange(len(points), dtype=np.int64) - np.repeat(begin, size)
    ahead = np.concatenate((points, np.zeros(3, np.uint64)))
    n = len(points)
    three = mixed(((ahead[:n] << np.uint64(42)) ^ (ahead[1 : n + 1] << np.uint64(21)) ^ ahead[2 : n + 2]) * M1)
    # past the end of a word the fourth character counts as none
    fourth = np.where(place + 3 < np.repeat(size, size), ahead[3:], 0)
    four = mixed((three + fourth + np.uint64(1)) * M1)
    whole = mixed(np.add.reduceat(mixed((points << np.uint64(20) | place.astype(np.uint64)) * M1), begin))
    starts = place + 2 < np.repeat(size, size)
    grams = size - 2
    each = 2 * grams + 1
    first = np.cumsum(each) - each
    out = np.empty(int(each.sum()), np.int64)
    words_end = np.uint64(buckets // 2)
    rest = np.uint64(buckets - 1) - words_end
    out[first] = (whole % words_end).astype(np.int64)
    at = np.repeat(first + 1 - (np.cumsum(grams) - grams), grams) + np.arange(int(grams.sum()))
    out[at] = (words_end + three[starts] % rest).astype(np.int64)
    out[at + np.repeat(grams, grams)] = (words_end + four[starts] % rest).astype(np.int64)
    return out, first


def _counted(text: str) -> tuple[Counter, int]:
    words = text.split()
    return Counter(words), sum(map(eq, words, words[1:]))


def _text_features(text: str, buckets: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct bucket ids and their weights, which sum to 1; none for a text without words."""
    words, twins = _counted(text)
    if not words:
        return np.zeros(0, np.int64), np.zeros(0, np.float32)
    ids, first = word_features(list(words), buckets)
    times = np.repeat(np.fromiter(words.values(), np.int64, len(words)), np.diff(first, append=len(ids)))
    total = np.bincount(ids, times, buckets)
    total[buckets - 1] = twins
    at = np.flatnonzero(total)
    return at, (total[at] / total[at].sum()).astype(np.float32)


def untrained(cfg: ClassifierConfig) -> tuple[Classifier, np.random.Generator]:
    rng = np.random.default_rng(cfg.seed)
    return Classifier(rng.normal(0, 1 / cfg.width, (cfg.buckets, cfg.width)).astype(np.float32), np.zeros((2, cfg.width), np.float32), np.zeros(2, np.float32)), rng


def descend(model: Classifier, at: np.ndarray, share: np.ndarray, label: int, rate: float) -> None:
    """One step on one text: its buckets, their shares, its class."""
    h = share @ model.vectors[at] if len(at) else np.zeros(model.vectors.shape[1], np.float32)
    z = model.weights @ h + model.bias
    p = np.exp(z - z.max())
    p /= p.sum()
    p[label] -= 1
    back = p @ model.weights
    model.weights -= rate * np.outer(p, h)
    model.bias -= rate * 0.1 * p
    if len(at):  # a step of its usual length for the mean vector, shared out by weight
        model.vectors[at] -= (rate / float(share @ share)) * share[:, None] * back


def train_features(data: list[tuple[np.ndarray, np.ndarray, int]], cfg: ClassifierConfig) -> Classifier:
    """Fit on (buckets, shares, class 0 or 1) of each text. Without texts the classifier is even-handed."""
    model, rng = untrained(cfg)
    steps, done = max(1, cfg.epochs * len(data)), 0
    for _ in range(cfg.epochs):
        for i in rng.permutation(len(data)):
            descend(model, *data[i], cfg.rate * (1 - done / steps))
            done += 1
    return model


def train(texts: list[str], classes: list[int], cfg: ClassifierConfig = ClassifierConfig()) -> Classifier:
    return train_features([(*_text_features(t, cfg.buckets), c) for t, c in zip(texts, classes, strict=True)], cfg)


class Scorer:
    """Scores of texts; sums of words met before are remembered, up to a bound."""

    def __init__(self, model: Classifier, limit: int = 250_000):
        self.model, self.limit = model, limit
        self._start()

    def _start(self) -> None:
        self.rows: dict[str, int] = {}
        self.sums = np.zeros((1024, self.model.vectors.shape[1] + 1), np.float32)

    def _learn(self, words: list[str]) -> None:
        have, need = len(self.rows), len(self.rows) + len(words)
        if need > len(self.sums):
            self.sums = np.concatenate((self.sums, np.zeros((max(need, len(self.sums)), self.sums.shape[1]), np.float32)))
        ids, first = word_features(words, len(self.model.vectors))
        self.sums[have:need, :-1] = np.add.reduceat(self.model.vectors[ids], first)
        self.sums[have:need, -1] = np.diff(first, append=len(ids))
        self.rows.update(zip(words, range(have, need), strict=True))

    def __call__(self, texts: list[str]) -> np.ndarray:
        """The share of class 1 for each text."""
        counted = [_counted(t) for t in texts]
        if len(self.rows) > self.limit:
            self._start()
        new: set[str] = set()
        for words, _ in counted:
            new.update(w for w in words if w not in self.rows)
        new_words = list(new)
        for start in range(0, len(new_words), 50_000):
            self._learn(new_words[start : start + 50_000])
        out = np.empty(len(texts))
        m = self.model
        for i, (words, twins) in enumerate(counted):
            h = np.zeros(m.vectors.shape[1])
            if words:
                at = np.fromiter(map(self.rows.__getitem__, words), np.int64, len(words))
                total = np.fromiter(words.values(), np.float64, len(words)) @ self.sums[at]
                h = (total[:-1] + twins * m.vectors[-1]) / (total[-1] + twins)
            z = m.weights @ h + m.bias
            out[i] = 1 / (1 + np.exp(np.clip(z[0] - z[1], -700, 700)))
        return out


def labelled_sample(docs: DataFrame, labels: DataFrame, cfg: ClassifierConfig) -> DataFrame:
    """doc_id, text, quality of ``most_docs`` labelled ids, chosen by a hash of the id; null and other labels are left out.

    Rows of documents that repeat an id are one: the least text.
    """
    named = labels.select(F.col("doc_id").cast("long").alias("_id"), F.col("quality").cast("int").alias("quality")).where("quality in (0, 1) and _id is not null")
    # of an id with several labels the smallest holds
    named = named.groupBy("_id").agg(F.min("quality").alias("quality"))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    chosen = named.orderBy(F.xxhash64(F.lit(cfg.seed), "_id"), "_id").limit(cfg.most_docs)  # TakeOrdered: bounded
    found = rows.join(F.broadcast(chosen), rows["doc_id"] == chosen["_id"])
    return found.groupBy("doc_id", "quality").agg(F.min("text").alias("text")).select("doc_id", "text", "quality")


def fit(docs: DataFrame, labels: DataFrame, cfg: ClassifierConfig = ClassifierConfig()) -> Classifier:
    """Fit on the sample. Null and empty texts have no features and teach the bias alone; empty tables give an even-handed classifier."""

    def features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            got = [_text_features(t.as_py() or "", cfg.buckets) for t in batch.column(1)]
            cols = [batch.column(0), pa.array([a.astype("<i4").tobytes() for a, _ in got], pa.binary()), pa.array([s.astype("<f4").tobytes() for _, s in got], pa.binary()), batch.column(2)]
            yield pa.RecordBatch.from_arrays(cols, ["doc_id", "at", "share", "quality"])

    rows = arrow_map(labelled_sample(docs, labels, cfg), features, "doc_id long, at binary, share binary, quality int").toArrow().sort_by("doc_id")
    columns = (rows.column(c).to_pylist() for c in ("at", "share", "quality"))
    return train_features([(np.frombuffer(a, "<i4").astype(np.int64), np.frombuffer(x, "<f4"), c) for a, x, c in zip(*columns, strict=True)], cfg)


def scored(docs: DataFrame, model: Classifier, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, score (share of class 1) for each row.

    A null text counts as empty; texts without words score the bias alone. Repeated rows give repeated
    rows; extra columns are left out; an empty table gives an empty result.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)  # buckets x width floats

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        score = Scorer(shared.value)
        for batch in batches:
            keys, texts = batch.column(0), [t or "" for t in batch.column(1).to_pylist()]
            for part in by_bytes(texts):
                yield pa.RecordBatch.from_arrays([keys[part], pa.array(score(texts[part]), pa.float64())], ["doc_id", "score"])

    return arrow_map(docs.selectExpr(f"cast(`{id_col}` as long) as doc_id", f"`{text}` as text"), run, "doc_id long, score double")


def op8(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``scored`` for all documents, fitted on labels that are not held out; nulls, repeats and empty tables as there."""
    docs = documents(spark, sf_dir)
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    third = F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3 == 1, F.lit(False))
    model = fit(docs, labels.where(~third))
    return scored(docs, model).select("doc_id", third.alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
