"""Token ids in a binary format of frequency-ranked, byte-aligned codes.

An id is written as its rank by frequency in the corpus, in one to four bytes, low byte first; how
many bytes each takes is kept apart, two bits an id, four ids to a control byte. So the decoder never
branches on a value: a table of 256 rows turns control bytes into lengths, running sums into places,
and the ranks come out of a few numpy gathers.

A folder has ``ranks`` (one row for each id of the vocabulary: its rank and count) and ``blocks``: Parquet
rows in ascending document order, each a block of consecutive documents of one shard with the bytes
above. Parquet is only the container, so that blocks go through Spark's writers to any file system and
a lost task is written again.
"""

from __future__ import annotations

import os
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from vecfloat.llm._chunks import BatchEncoder, Runs, as_runs, by_size, gathered, ids_of, joined
from vecfloat.llm._stage import arrow_map, discard, documents, new_path, settled, stage

BLOCK_IDS = 1 << 17

_LENGTHS = np.array([[(c >> shift & 3) + 1 for shift in (0, 2, 4, 6)] for c in range(256)], np.uint8)


def pack(ranks: np.ndarray) -> tuple[bytes, bytes]:
    """Control and data bytes of an array of ranks under 2**32."""
    ranks = ranks.astype("<u4")
    more = (ranks > 0xFF).astype(np.uint8) + (ranks > 0xFFFF) + (ranks > 0xFFFFFF)
    codes = np.zeros(-(-len(ranks) // 4) * 4, np.uint8)
    codes[: len(ranks)] = more
    codes = codes.reshape(-1, 4)
    control = codes[:, 0] | codes[:, 1] << 2 | codes[:, 2] << 4 | codes[:, 3] << 6
    used = np.arange(4) <= more[:, None]
    return control.tobytes(), ranks.view(np.uint8).reshape(-1, 4)[used].tobytes()


def unpack(n: int, control: bytes, data: bytes) -> np.ndarray:
    """The n ranks again."""
    lengths = _LENGTHS[np.frombuffer(control, np.uint8)].reshape(-1)[:n].astype(np.int64)
    starts = np.cumsum(lengths) - lengths
    octets = np.frombuffer(data + b"\0\0\0", np.uint8)
    out = octets[starts].astype(np.uint32)
    for k in (1, 2, 3):
        longer = np.flatnonzero(lengths > k)
        if not len(longer):
            break
        out[longer] |= octets[starts[longer] + k].astype(np.uint32) << np.uint32(8 * k)
    return out


class LibraryEncoder:
    """Texts to ids by the tokenizers library; words of letters go to it many to a string.

    The string of an added token (such as the end of a text) inside a text is that token, as the library
    has it unless told otherwise; such texts go to the library whole. With ``special_as_text`` the strings of
    special tokens are ordinary text.
    """

    def __init__(self, path: str, pattern: str, special_as_text: bool = False):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.plain, self.tokenizer = Tokenizer.from_file(path), Tokenizer.from_file(path)
        self.tokenizer.encode_special_tokens = True  # for pieces, which hold no whole one but by being joined
        vocabulary = self.tokenizer.get_vocab()
        added = self.plain.get_added_tokens_decoder().values()
        self.added = [t.content for t in added if not (special_as_text and t.special)]
        self.dtype = "<u2" if len(vocabulary) <= 1 << 16 else "<u4"
        self.opens = np.zeros(max(vocabulary.values()) + 1, bool)
        self.opens[[i for t, i in vocabulary.items() if t.startswith("\u0120")]] = True  # tokens that begin with a space
        self._pieces = BatchEncoder(regex.compile(pattern).findall, self._words, self._matches, self.dtype)

    def encode(self, texts: pa.Array) -> Runs:
        """The ids of each text; null counts as empty."""
        texts = pc.fill_null(texts.cast(pa.large_string()), "")
        whole = np.zeros(len(texts), bool)
        for content in self.added:
            whole |= np.asarray(pc.match_substring(texts, content))
        if not whole.any():
            return self._pieces(texts)
        parts = [self._pieces(texts.filter(pa.array(~whole))), as_runs([self.plain.encode(t, add_special_tokens=False).ids for t in texts.filter(pa.array(whole)).to_pylist()], self.dtype)]
        place = np.empty(len(texts), np.int64)
        place[np.concatenate((np.flatnonzero(~whole), np.flatnonzero(whole)))] = np.arange(len(texts))
        return Runs(*joined(parts).take(place))

    def _matches(self, matches: list[str]) -> Runs:
        return as_runs([e.ids for e in self.tokenizer.encode_batch_fast(matches, add_special_tokens=False)], self.dtype)

    def _words(self, words: list[str]) -> Runs:
        """A space opens each word, and the pattern cuts there; so do the ids of words joined to one string."""
        strings = [" " + " ".join(words[i : i + 1000]) for i in range(0, len(words), 1000)]
        ids = [np.array(e.ids, self.dtype) for e in self.tokenizer.encode_batch_fast(strings, add_special_tokens=False)]
        flat = np.concatenate(ids) if ids else np.zeros(0, self.dtype)
        return Runs(flat, np.diff(np.flatnonzero(self.opens[flat]), append=len(flat)))


@lru_cache(maxsize=2)
def _encoder(path: str, pattern: str, special_as_text: bool = False) -> LibraryEncoder:
    return LibraryEncoder(path, pattern, special_as_text)


def tokenized(docs: DataFrame, path: str, pattern: str, end_id: int | None = 0, special_as_text: bool = False, id_col: str = "doc_id", text: str = "text") -> tuple[DataFrame, str]:
    """doc_id, ids of each row by the tokenizers library, packed, and the packed type; ``end_id`` is appended.

    ``pattern`` is the split pattern of the tokenizer; its matches are encoded separately by the library as well.
    A null text counts as empty and has the end id alone; repeated rows are repeated documents; extra
    columns are left out; an empty table gives an empty result.
    """
    dtype = _encoder(path, pattern, special_as_text).dtype
    end = b"" if end_id is None else np.array([end_id], dtype).tobytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = _encoder(path, pattern, special_as_text)
        for batch in gathered(batches):
            for part in by_size(batch.column(1)):
                runs = encoder.encode(batch.column(1)[part])
                ids = [runs.flat[a : a + n].tobytes() + end for a, n in zip(runs.begin.tolist(), runs.size.tolist(), strict=True)]
                yield pa.RecordBatch.from_arrays([batch.column(0)[part], pa.array(ids, pa.binary())], ["doc_id", "ids"])

    return arrow_map(docs.selectExpr(f"cast(`{id_col}` as long) as doc_id", f"`{text}` as text"), run, "doc_id long, ids binary"), dtype


def frequency_ranks(tokens: DataFrame, dtype: str) -> DataFrame:
    """id, n, rank over all ids that occur; the most frequent has rank 0, ties go to the smaller id.

    One row per id of the vocabulary, so the window below runs over a bounded table.
    """

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(0, np.int64)
        for batch in batches:
            seen = np.bincount(ids_of(b"".join(batch.column(0).to_pylist()), dtype))
            if len(seen) > len(total):
                total = np.pad(total, (0, len(seen) - len(total)))
            total[: len(seen)] += seen
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(total[at])], ["id", "n"])

    sums = arrow_map(tokens.select("ids"), count, "id long, n long").groupBy("id").agg(F.sum("n").alias("n"))
    return sums.withColumn("rank", F.row_number().over(Window.orderBy(F.desc("n"), "id")).cast("long") - 1)


_BLOCKS = "shard int, block int, shard_offset long, n_ids long, doc_ids array<bigint>, lengths array<bigint>, control binary, data binary"


def write(tokens: DataFrame, dtype: str, folder: str) -> None:
    """Write ``tokens`` (doc_id, ids packed as ``dtype``) below ``folder`` in ascending doc_id order, nulls first; ties by ids."""
    spark = tokens.sparkSession
    frequency_ranks(tokens, dtype).write.parquet(f"{folder}/ranks")
    ranks = read_ranks(spark, folder)
    by_id = np.zeros(int(ranks.max()) + 1 if len(ranks) else 1, np.uint32)
    by_id[ranks] = np.arange(len(ranks), dtype=np.uint32)
    width = np.dtype(dtype).itemsize

    def blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shard, block, offset = TaskContext.get().partitionId(), 0, 0
        docs, held, size = [], [], 0

        def flush() -> pa.RecordBatch:
            nonlocal block, offset, docs, held, size
            control, data = pack(by_id[ids_of(b"".join(held), dtype)])
            lengths = [len(x) // width for x in held]
            row = [[shard], [block], [offset], [sum(lengths)], [docs], [lengths], [control], [data]]
            block, offset, docs, held, size = block + 1, offset + sum(lengths), [], [], 0
            return pa.RecordBatch.from_pydict(dict(zip(names, row, strict=True)), schema=schema)

        for batch in batches:
            for key, ids in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                docs.append(key)
                held.append(ids.as_buffer().to_pybytes())
                size += len(held[-1])
                if size >= width * BLOCK_IDS or len(docs) >= BLOCK_IDS:
                    yield flush()
        if docs:
            yield flush()

    schema = pa.schema([("shard", pa.int32()), ("block", pa.int32()), ("shard_offset", pa.int64()), ("n_ids", pa.int64()), ("doc_ids", pa.list_(pa.int64())), ("lengths", pa.list_(pa.int64())), ("control", pa.binary()), ("data", pa.binary())])
    names = schema.names
    ordered = tokens.repartitionByRange("doc_id").sortWithinPartitions("doc_id", "ids")
    arrow_map(ordered, blocks, _BLOCKS).write.option("compression", "none").parquet(f"{folder}/blocks")


def read_ranks(spark: SparkSession, folder: str) -> np.ndarray:
    """Ids in rank order; at most one for each id of the vocabulary."""
    rows = spark.read.schema("id long, n long, rank long").parquet(f"{folder}/ranks").orderBy("rank").select("id").collect()
    return np.array([r.id for r in rows], np.int64)


def read(spark: SparkSession, folder: str, with_ids: bool = True) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 and, unless left out, ids of each document of the files."""
    table = read_ranks(spark, folder).astype("<u4")
    files = spark.read.schema(_BLOCKS).parquet(f"{folder}/blocks")
    # one row for each file that was written
    sums = files.groupBy("shard").agg(F.sum("n_ids").alias("n"))
    starts = sums.select("shard", (F.sum("n").over(Window.orderBy("shard")) - F.col("n")).alias("shard_start"))

    def decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for start, docs, lengths, control, data in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                ids = table[unpack(sum(lengths), control, data)]
                ends = np.cumsum(lengths)
                begins = ends - lengths
                each = [ids[a:b] for a, b in zip(begins.tolist(), ends.tolist(), strict=True)]
                cols = [pa.array(docs, pa.int64()), pa.array(begins + start), pa.array(np.array(lengths, np.int64)), pa.array([zlib.crc32(x.tobytes()) for x in each], pa.int64())]
                names = ["doc_id", "start", "n_tokens", "ids_crc32"]
                if with_ids:
                    cols.append(pa.array(each, pa.list_(pa.int64())))
                    names.append("ids")
                yield pa.RecordBatch.from_arrays(cols, names)

    rows = files.join(F.broadcast(starts), "shard").select((F.col("shard_start") + F.col("shard_offset")).alias("start"), "doc_ids", "lengths", "control", "data")
    return arrow_map(rows, decode, "doc_id long, start long, n_tokens long, ids_crc32 long" + ", ids array<bigint>" * with_ids)


def op7(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What the files of all documents hold, read back.

    A null text counts as empty and has the end id alone; repeated rows are repeated documents; an empty
    table gives files without blocks and an empty result; extra columns are left out.
    """
    from vecfloat import _tokenizer_assets as public

    def run() -> DataFrame:
        tokens, dtype = tokenized(documents(spark, sf_dir), public.path("byte_bpe_50k.json"), public.PATTERN)
        tokens = stage(tokens, "token-ids")
        folder = new_path(spark, "token-files")
        write(tokens, dtype, folder)
        discard(tokens)
        return read(spark, folder, with_ids=False)

    return settled(spark, run, "token-result")
