"""Tokens of whole texts, by way of the distinct words of a batch.

The public split pattern never joins characters across a single space between two others that are not
white space: the space belongs to what follows. So such a text is its first piece and " " + each later
piece, and each distinct piece of a batch needs encoding once; most are one word of letters, or that
and a comma or full stop. Texts with white space at any edge of a piece (double spaces, a space beside
a line break, ...) are cut by the pattern as a whole. Pieces are told apart and counted by Arrow, and ids
are put together by numpy, so the cost in Python is per distinct piece.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Everything that str.isspace() or the split pattern takes for white space.
_WHITE = r"[\s\x0b\x1c-\x1f\x{85}\p{Z}]"
_EDGE = f"^{_WHITE}|{_WHITE}$| {_WHITE}|{_WHITE} "
_WORD, _WORD_STOP = r"^\p{L}+$", r"^\p{L}+[.,]$"


class Runs:
    """Many sequences in one array: ``flat``, and where each begins and how long it is."""

    def __init__(self, flat: np.ndarray, size: np.ndarray):
        self.flat, self.size = flat, size
        self.begin = np.cumsum(size) - size

    def take(self, codes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The runs named by ``codes``, one after the other, and the size of each."""
        size = self.size[codes]
        at = np.repeat(self.begin[codes] - (np.cumsum(size) - size), size)
        at += np.arange(len(at))
        return self.flat[at], size


def joined(parts: list[Runs]) -> Runs:
    return Runs(np.concatenate([p.flat for p in parts]), np.concatenate([p.size for p in parts]))


def as_runs(lists: list[list[int]], dtype) -> Runs:
    size = np.fromiter(map(len, lists), np.int64, len(lists))
    return Runs(np.fromiter((x for ids in lists for x in ids), dtype, int(size.sum())), size)


class KnownWords:
    """Ids of words met before; it starts afresh beyond ``limit`` words."""

    def __init__(self, encode: Callable[[list[str]], Runs], limit: int = 300_000):
        self.encode, self.limit, self.code, self.runs = encode, limit, {}, None

    def __call__(self, words: list[str]) -> Runs:
        if len(self.code) > self.limit:
            self.code, self.runs = {}, None
        get = self.code.get
        codes = np.fromiter((get(w, -1) for w in words), np.int64, len(words))
        new = np.flatnonzero(codes < 0)
        if len(new) or self.runs is None:
            unknown = [words[i] for i in new]
            codes[new] = len(self.code) + np.arange(len(new))
            self.code.update(zip(unknown, codes[new].tolist(), strict=True))
            runs = self.encode(unknown)
            self.runs = runs if self.runs is None else joined([self.runs, runs])
        return Runs(*self.runs.take(codes))


class BatchEncoder:
    """``split``: the pattern's matches of a string. ``encode_words``: distinct words of letters -> the ids of
    " " + each. ``encode_matches``: other distinct matches -> the ids of each."""

    def __init__(self, split: Callable[[str], list[str]], encode_words: Callable[[list[str]], Runs], encode_matches: Callable[[list[str]], Runs], dtype: str = "<u4"):
        self.split, self.encode_words, self.encode_matches, self.dtype = split, KnownWords(encode_words), encode_matches, dtype

    def __call__(self, texts: pa.Array) -> Runs:
        """The ids of each text; null counts as empty."""
        texts = pc.fill_null(texts.cast(pa.large_string()), "")
        n = len(texts)
        if not n:
            return Runs(np.zeros(0, self.dtype), np.zeros(0, np.int64))
        whole = np.asarray(pc.or_(pc.match_substring_regex(texts, _EDGE), pc.equal(texts, "")))
        cut = pc.split_pattern(texts.filter(pa.array(~whole)), " ")
        offsets = cut.offsets.to_numpy() - cut.offsets[0].as_py()
        pieces = cut.flatten()
        encoded = pieces.dictionary_encode()
        distinct, codes = encoded.dictionary, encoded.indices.to_numpy().astype(np.int64)

        one = np.asarray(pc.match_substring_regex(distinct, _WORD))
        stop = np.asarray(pc.match_substring_regex(distinct, _WORD_STOP))
        stopped = distinct.filter(pa.array(stop))
        odd = np.flatnonzero(~(one | stop))
        strings = [" " + s for s in distinct.take(pa.array(odd)).to_pylist()]
        strings += pieces.take(pa.array(offsets[:-1])).to_pylist() + texts.filter(pa.array(whole)).to_pylist()
        matches = [self.split(s) for s in strings]

        # units: words of letters, coded from 0, then all other matches
        more_words: dict[str, int] = {}
        others: dict[str, int] = {".": 0, ",": 1}
        coded = []
        for found in matches:
            for m in found:
                if m[0] == " " and m[1:].isalpha():
                    coded.append(more_words.setdefault(m[1:], len(more_words)))
                else:
                    coded.append(~others.setdefault(m, len(others)))
        bodies = pa.chunked_array(
            [distinct.filter(pa.array(one)), pc.utf8_slice_codeunits(stopped, 0, -1), pa.array(list(more_words), pa.large_string())], pa.large_string()
        ).combine_chunks()
        bodies = bodies.dictionary_encode()
        body_codes, words = bodies.indices.to_numpy().astype(np.int64), bodies.dictionary
        a, b = int(one.sum()), int(one.sum() + stop.sum())
        units = joined([self.encode_words(words.to_pylist()), self.encode_matches(list(others))])
        n_words = len(words)

        # each distinct piece as units; then pieces that start a text, then whole texts
        in_matches = np.array(coded, np.int64)
        in_matches = np.where(in_matches >= 0, body_codes[b:][np.maximum(in_matches, 0)] if len(more_words) else 0, n_words + ~in_matches)
        sizes = np.fromiter(map(len, matches), np.int64, len(matches))
        size = np.ones(len(distinct), np.int64)
        size[stop] = 2
        size[odd] = sizes[: len(odd)]
        begin = np.cumsum(size) - size
        flat = np.zeros(int(size.sum()), np.int64)
        flat[begin[one]] = body_codes[:a]
        flat[begin[stop]] = body_codes[a:b]
        flat[begin[stop] + 1] = n_words + np.asarray(pc.equal(pc.utf8_slice_codeunits(stopped, -1), ",")).astype(np.int64)
        split_at = int(sizes[: len(odd)].sum())
        at = np.repeat(begin[odd] - (np.cumsum(sizes[: len(odd)]) - sizes[: len(odd)]), sizes[: len(odd)]) + np.arange(split_at)
        flat[at] = in_matches[:split_at]
        by_piece = joined([Runs(flat, size), Runs(in_matches[split_at:], sizes[len(odd) :])])
        # ids of each piece
        ids, unit_size = units.take(by_piece.flat)
        ends = np.concatenate(([0], np.cumsum(unit_size)))
        spans = Runs(ids, ends[by_piece.begin + by_piece.size] - ends[by_piece.begin])

        n_cut = len(offsets) - 1
        codes[offsets[:-1]] = len(distinct) + np.arange(n_cut)
        count = np.ones(n, np.int64)
        count[~whole] = np.diff(offsets)
        first = np.cumsum(count) - count
        sequence = np.empty(int(count.sum()), np.int64)
        sequence[first[whole]] = len(distinct) + n_cut + np.arange(int(whole.sum()))
        sequence[np.repeat(~whole, count)] = codes
        ids, size = spans.take(sequence)
        ends = np.concatenate(([0], np.cumsum(size)))
        return Runs(ids.astype(self.dtype, copy=False), ends[first + count] - ends[first])


def by_bytes(texts: list[str], most: int = 1 << 22) -> Iterator[slice]:
    """Slices of consecutive texts of about ``most`` characters, at least one text each."""
    start = held = 0
    for i, t in enumerate(texts):
        if held and held + len(t) > most:
            yield slice(start, i)
            start, held = i, 0
        held += len(t)
    if start < len(texts):
        yield slice(start, len(texts))


def by_size(texts: pa.Array, most: int = 1 << 24) -> Iterator[slice]:
    """The same for an Arrow array, by bytes."""
    length = np.asarray(pc.fill_null(pc.binary_length(texts), 0)).astype(np.int64)
    start = held = 0
    for i, size in enumerate(length.tolist()):
        if held and held + size > most:
            yield slice(start, i)
            start, held = i, 0
        held += size
    if start < len(texts):
        yield slice(start, len(texts))


def gathered(batches: Iterator[pa.RecordBatch], most: int = 1 << 24) -> Iterator[pa.RecordBatch]:
    """Batches joined to about ``most`` bytes: words repeat more in a larger one."""
    held: list[pa.RecordBatch] = []
    size = 0
    for batch in batches:
        held.append(batch)
        size += batch.nbytes
        if size >= most:
            yield pa.concat_batches(held)
            held, size = [], 0
    if held:
        yield pa.concat_batches(held)


def ids_of(packed, dtype: str = "<u4") -> np.ndarray:
    return np.frombuffer(packed, dtype)
