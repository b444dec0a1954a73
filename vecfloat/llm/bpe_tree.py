"""Byte-level BPE by a segment tree, and its decoding.

A tree over the byte positions of a piece holds at each leaf the rank of the pair that starts there,
and at each inner node the leftmost least one below it. The root names the next merge; a merge
changes the leaves of the merged token, of the one it swallowed and of the one before, each a point
update along one path to the root. Pieces of up to 64 bytes are encoded side by side in numpy, all
trees of one width in one array; longer ones by the same tree alone, in n log n steps.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession

from vecfloat.llm._chunks import BatchEncoder, Runs, as_runs, by_size, joined
from vecfloat.llm._stage import arrow_map, documents

_NONE = np.int64(1) << np.int64(62)


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(token): int(rank) for token, rank in (line.split() for line in f if line.strip())}


class ByteBPE:
    """Encoder of single pieces (matches of the split pattern) by ranks."""

    WIDE = 64

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks = ranks
        self.tokens: dict[int, bytes] = {r: t for t, r in ranks.items()}
        self.byte_id = np.array([ranks[bytes([b])] for b in range(256)], np.int64)
        pairs: dict[int, int] = {}
        for token, rank in ranks.items():
            for i in range(1, len(token)):
                a, b = ranks.get(token[:i]), ranks.get(token[i:])
                if a is not None and b is not None:
                    pairs[a << 32 | b] = rank
        self.pair_rank = pairs
        # open addressing; a miss ends at an empty slot
        size = 1 << max(4, (4 * len(pairs)).bit_length())
        self._slots, self._values, self._shift = np.full(size, -1, np.int64), np.zeros(size, np.int64), np.uint64(64 - (size.bit_length() - 1))
        self._last = np.int64(size - 1)
        keys, values = np.fromiter(pairs.keys(), np.int64, len(pairs)), np.fromiter(pairs.values(), np.int64, len(pairs))
        at = self._slot(keys)
        while len(keys):
            free = self._slots[at] < 0
            first = np.zeros(len(keys), bool)
            first[np.unique(at, return_index=True)[1]] = True
            put = free & first
            self._slots[at[put]], self._values[at[put]] = keys[put], values[put]
            keys, values, at = keys[~put], values[~put], (at[~put] + 1) & self._last

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        return ((keys.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> self._shift).view(np.int64)

    def _rank_of(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Rank of each pair, or _NONE."""
        keys = a << np.int64(32) | b
        at = self._slot(keys)
        found = self._slots[at]
        out = np.where(found == keys, self._values[at], _NONE)
        open_ = np.flatnonzero((found != keys) & (found >= 0))
        while len(open_):
            at[open_] = (at[open_] + 1) & self._last
            found = self._slots[at[open_]]
            hit = found == keys[open_]
            out[open_[hit]] = self._values[at[open_[hit]]]
            open_ = open_[~hit & (found >= 0)]
        return out

    def encode_piece(self, piece: bytes) -> list[int]:
        """One piece, of any length, by one tree: 8 bytes a node and 4 a link, some 40 a byte of the piece."""
        if piece in self.ranks:
            return [self.ranks[piece]]
        n = len(piece)
        if n < 2:
            return [int(self.byte_id[b]) for b in piece]
        pair_rank, none = self.pair_rank, int(_NONE)
        width = 1 << (n - 1).bit_length()
        ids = self.byte_id[np.frombuffer(piece, np.uint8)]
        nodes = np.full(2 * width, _NONE, np.int64)
        rank = self._rank_of(ids[:-1], ids[1:])
        nodes[width : width + n - 1] = np.where(rank == _NONE, _NONE, rank * width + np.arange(n - 1))
        step = width
        while step > 1:
            nodes[step // 2 : step] = np.minimum(nodes[step : 2 * step : 2], nodes[step + 1 : 2 * step : 2])
            step //= 2
        links = [ids.astype(np.int32), np.arange(1, n + 1, dtype=np.int32), np.arange(-1, n, dtype=np.int32)]
        del ids, rank
        tree, (token, after, before) = memoryview(nodes), map(memoryview, links)

        def put(i: int, value: int) -> None:
            p = width + i
            tree[p] = value
            p >>= 1
            while p:
                a, b = tree[2 * p], tree[2 * p + 1]
                least = a if a < b else b
                if tree[p] == least:
                    return
                tree[p] = least
                p >>= 1

        def pair(i: int) -> int:
            j = after[i]
            r = pair_rank.get(token[i] << 32 | token[j]) if j < n else None
            return none if r is None else r * width + i

        while (top := tree[1]) != none:
            rank, i = divmod(top, width)
            j = after[i]
            k = after[j]
            token[i], after[i] = rank, k
            if k < n:
                before[k] = i
            put(j, none)
            put(i, pair(i))
            if before[i] >= 0:
                put(before[i], pair(before[i]))
        out, i = [], 0
        while i < n:
            out.append(token[i])
            i = after[i]
        return out

    def encode_pieces(self, pieces: list[bytes]) -> Runs:
        """Many pieces; those of one width together."""
        ranks = self.ranks
        known = [ranks.get(p) for p in pieces]
        widths: dict[int, list[int]] = {}
        for i, r in enumerate(known):
            if r is None:
                n = len(pieces[i])
                widths.setdefault(1 << (n - 1).bit_length() if 1 < n <= self.WIDE else 0, []).append(i)
        single = [i for i, r in enumerate(known) if r is not None]
        order, parts = [single], [Runs(np.fromiter((known[i] for i in single), np.int64, len(single)), np.ones(len(single), np.int64))]
        for width, which in widths.items():
            for start in range(0, len(which), 20_000):
                part = which[start : start + 20_000]
                chosen = [pieces[i] for i in part]
                order.append(part)
                parts.append(self._side_by_side(chosen, width) if width else as_runs([self.encode_piece(p) for p in chosen], np.int64))
        place = np.empty(len(pieces), np.int64)
        place[np.concatenate([np.array(x, np.int64) for x in order])] = np.arange(len(pieces))
        return Runs(*joined(parts).take(place))

    def _side_by_side(self, pieces: list[bytes], width: int) -> Runs:
        n = len(pieces)
        length = np.fromiter(map(len, pieces), np.int64, n)
        col = np.arange(width)
        live = col < length[:, None]
        token = np.zeros((n, width + 1), np.int64)
        token[:, :width][live] = self.byte_id[np.frombuffer(b"".join(pieces), np.uint8)]
        after = np.broadcast_to(np.arange(1, width + 2), (n, width + 1)).copy()
        before = np.broadcast_to(np.arange(-1, width), (n, width + 1)).copy()
        tree = np.full((n, 2 * width), _NONE, np.int64)
        row, at = np.nonzero(col < length[:, None] - 1)
        rank = self._rank_of(token[row, at], token[row, at + 1])
        tree[row, width + at] = np.where(rank == _NONE, _NONE, rank * width + at)
        step = width
        while step > 1:
            tree[:, step // 2 : step] = np.minimum(tree[:, step : 2 * step : 2], tree[:, step + 1 : 2 * step : 2])
            step //= 2
        row = np.flatnonzero(tree[:, 1] != _NONE)
        while len(row):
            top = tree[row, 1]
            i = top % width
            j = after[row, i]
            k = after[row, j]
            token[row, i], after[row, i], before[row, k], live[row, j] = top // width, k, i, False
            h = before[row, i]
            tree[row, width + j] = _NONE
            has_k, has_h = k < length[row], h >= 0
            r = self._rank_of(token[row, i], token[row, np.minimum(k, width)])
            tree[row, width + i] = np.where(has_k & (r != _NONE), r * width + i, _NONE)
            rows_h, h = row[has_h], h[has_h]
            r = self._rank_of(token[rows_h, h], token[rows_h, i[has_h]])
            tree[rows_h, width + h] = np.where(r == _NONE, _NONE, r * width + h)
            rows, p = np.concatenate((row, row, rows_h)), np.concatenate((width + i, width + j, width + h)) >> 1
            while p[0]:  # all paths have one length
                tree[rows, p] = np.minimum(tree[rows, 2 * p], tree[rows, 2 * p + 1])
                p >>= 1
            row = row[tree[row, 1] != _NONE]
        return Runs(token[:, :width][live], live.sum(1))


class TextCodec:
    """Whole texts: split by the pattern, each match encoded separately; decoding by table."""

    def __init__(self, path: str, pattern: str):
        self.bpe = ByteBPE(read_ranks(path))
        self.encode = BatchEncoder(
            regex.compile(pattern).findall,
            lambda words: self.bpe.encode_pieces([b" " + w.encode() for w in words]),
            lambda matches: self.bpe.encode_pieces([m.encode() for m in matches]),
        )
        names = [self.bpe.tokens.get(i, b"") for i in range(max(self.bpe.tokens) + 1)]
        decimal = [b",%d" % i for i in range(len(names))]
        self._bytes, self._decimal = (Runs(np.frombuffer(b"".join(x), np.uint8), np.fromiter(map(len, x), np.int64, len(x))) for x in (names, decimal))

    def decode(self, ids: np.ndarray) -> bytes:
        return self._bytes.take(ids)[0].tobytes()

    def decimal(self, ids: np.ndarray) -> bytes:
        """The ids in decimal, joined by commas."""
        return self._decimal.take(ids)[0][1:].tobytes()


@lru_cache(maxsize=2)
def codec(path: str, pattern: str) -> TextCodec:
    """One codec for each worker process."""
    return TextCodec(path, pattern)


def encoded(docs: DataFrame, path: str, pattern: str, id_col: str = "doc_id", text: str = "text", with_ids: bool = True) -> DataFrame:
    """doc_id, n_tokens, ids (array; left out on request), ids_sha256, decoded_sha256 for each row.

    A null text counts as empty and has no ids. Repeated rows give repeated rows; extra columns are
    left out; an empty table gives an empty result. ``path`` must name the same file on all executors.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(path, pattern)
        for batch in batches:
            for part in by_size(batch.column(1), 1 << 22):
                runs = c.encode(batch.column(1)[part])
                shas, back = [], []
                for a, n in zip(runs.begin.tolist(), runs.size.tolist(), strict=True):
                    ids = runs.flat[a : a + n]
                    shas.append(hashlib.sha256(c.decimal(ids)).hexdigest())
                    back.append(hashlib.sha256(c.decode(ids)).hexdigest())
                cols = [batch.column(0)[part], pa.array(runs.size, pa.int64()), pa.array(shas, pa.string()), pa.array(back, pa.string())]
                names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
                if with_ids:
                    offsets = np.append(runs.begin, len(runs.flat)).astype(np.int32)
                    cols.append(pa.ListArray.from_arrays(pa.array(offsets), pa.array(runs.flat.astype(np.int32))))
                    names.append("ids")
                yield pa.RecordBatch.from_arrays(cols, names)

    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids array<int>" * with_ids
    return arrow_map(docs.selectExpr(f"cast(`{id_col}` as long) as doc_id", f"`{text}` as text"), run, schema)


def op9(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``encoded`` for all documents, without the ids; nulls, repeats and empty tables as there."""
    from vecfloat import _tokenizer_assets as public

    return encoded(documents(spark, sf_dir), public.path("byte_bpe_multi_50k.tiktoken"), public.PATTERN, with_ids=False)
