"""Secret scans: patterns of known shape, and strings a tokenizer finds hard.

A vocabulary learned from text spells words in few tokens and random strings in many, so a low number
of characters a token marks a random string. Strings that are hard for other reasons are left out:
digests of the usual lengths, UUIDs and dates are cut out of what is around them, and identifiers whose
words the vocabulary knows are skipped. What is left is tested whole, then in parts at its separators. Short
strings take few tokens whatever they are, so the test starts at a least length, a parameter of its own for
strings that mix letters and digits.
"""

from __future__ import annotations

import base64
import hashlib
import re
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from vecfloat.llm._stage import arrow_map, documents

#: The base patterns and the least length of what they must find.
ASSIGN = re.compile(r"""(?ai:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{16,}")
ASSIGN_LENGTH, ACCESS_LENGTH = 12, 18
KINDS = ("assign", "access", "hex", "random")

_CANDIDATE = re.compile(r"[A-Za-z0-9+/_=-]+")
_UUID = r"(?<![0-9a-fA-F])[0-9a-fA-F]{8}(?:-[0-9a-fA-F]{4}){3}-[0-9a-fA-F]{12}(?![0-9a-fA-F])"
_DIGEST = "|".join(rf"(?<![0-9A-Za-z])[0-9a-fA-F]{{{n}}}(?![0-9A-Za-z])" for n in (32, 40, 56, 64, 96, 128))
_DATE = r"(?<![0-9])[12][0-9]{3}-[01][0-9]-[0-3][0-9](?:T[0-2][0-9])?(?![0-9])"
_KNOWN = re.compile(f"{_UUID}|{_DIGEST}|{_DATE}")
_SEPARATORS = ("=", "/", "-_")
_IDENTIFIER = re.compile(r"[A-Za-z]+(?:[_/-]+[A-Za-z]+)*[0-9]{0,4}")
_WORD = re.compile(r"[A-Z]+(?![a-z])|[A-Z]?[a-z]+")


@dataclass(frozen=True)
class ScanConfig:
    """A string is random below ``max_ratio`` characters a token, from ``mixed_length`` characters on where it
    mixes letters and digits, else from ``length`` on. A word of an identifier is known when it has
    ``word_ratio`` letters a token, or is one token of two letters."""

    max_ratio: float = 1.9
    mixed_length: int = 12
    length: int = 20
    word_ratio: float = 2.5


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind, end) of the base patterns, leftmost and non-overlapping for each kind."""
    found = [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if m.end(2) - m.start(2) >= ASSIGN_LENGTH]
    if "AKIA" in text:
        found += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= ACCESS_LENGTH]
    found += [(m.start(), 2, m.end()) for m in HEX.finditer(text)]
    return sorted(found)


def _wordlike(word: str, tokenizer, cfg: ScanConfig) -> bool:
    n = len(tokenizer.encode_ordinary(" " + word.lower()))
    return len(word) >= (2 if n == 1 else cfg.word_ratio * n)


def _random(s: str, tokenizer, cfg: ScanConfig) -> bool:
    if len(s) < cfg.length and not (len(s) >= cfg.mixed_length and re.search("[A-Za-z]", s) and re.search("[0-9]", s)):
        return False
    if len(s) >= cfg.max_ratio * len(tokenizer.encode_ordinary(s)) or not re.search("[A-Za-z0-9]", s):
        return False
    return not (_IDENTIFIER.fullmatch(s) and all(len(p) == 1 or _wordlike(w, tokenizer, cfg) for p in re.split("[_/-]+", s) for w in _WORD.findall(p)))


def _pieces(text: str, start: int, end: int, cuts: list[tuple[int, int]]) -> Iterator[tuple[int, int]]:
    """What the sorted ``cuts`` leave of a span, without the separators beside them."""
    for a, b in cuts:
        if a < end and start < b:
            while start < a and text[a - 1] in "=/_-":
                a -= 1
            yield start, a
            start = max(start, b)
            while start < end and text[start] in "=/_-":
                start += 1
    yield start, end


def _random_parts(text: str, start: int, end: int, tokenizer, cfg: ScanConfig, level: int = 0) -> Iterator[tuple[int, int]]:
    """The span if it is random as a whole, else the random ones of its parts between separators."""
    if end - start < min(cfg.mixed_length, cfg.length):
        return
    if _random(text[start:end], tokenizer, cfg):
        yield start, end
    elif level < len(_SEPARATORS):
        for m in re.finditer(f"[^{_SEPARATORS[level]}]+", text[start:end]):
            yield from _random_parts(text, start + m.start(), start + m.end(), tokenizer, cfg, level + 1)


@lru_cache(maxsize=2)
def _tokenizer(path: str, pattern: str):
    import tiktoken

    with open(path, "rb") as f:
        ranks = {base64.b64decode(t): int(r) for t, r in (line.split() for line in f if line.strip())}
    return tiktoken.Encoding("local", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})


def random_spans(text: str, tokenizer, cfg: ScanConfig, taken: list[tuple[int, int, int]]) -> list[tuple[int, int, int]]:
    """Spans of random strings that no base span (``taken``, sorted by start) touches.

    Candidates and base spans are walked side by side, so a text of any length is read once.
    """
    found, at = [], 0
    covered: list[list[int]] = []  # the base spans as disjoint stretches
    for a, _, b in taken:
        if covered and a < covered[-1][1]:
            covered[-1][1] = max(covered[-1][1], b)
        else:
            covered.append([a, b])
    for m in _CANDIDATE.finditer(text):
        if m.end() - m.start() < min(cfg.mixed_length, cfg.length):
            continue
        while at < len(covered) and covered[at][1] <= m.start():
            at += 1
        cuts = [k.span() for k in _KNOWN.finditer(text, m.start(), m.end())]
        i = at
        while i < len(covered) and covered[i][0] < m.end():
            cuts.append(tuple(covered[i]))
            i += 1
        for start, end in _pieces(text, m.start(), m.end(), sorted(cuts)):
            found += [(a, 3, b) for a, b in _random_parts(text, start, end, tokenizer, cfg)]
    return found


def secret_spans(docs: DataFrame, path: str, pattern: str, cfg: ScanConfig = ScanConfig(), id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256, spans, n_random for each row of ``docs``.

    A null text counts as empty. Repeated rows give repeated rows; extra columns are left out; an
    empty table gives an empty result. Positions are code points, ends exclusive.
    """

    def name(spans: list[tuple[int, int, int]]) -> str:
        return ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in spans)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokenizer = _tokenizer(path, pattern)
        for batch in batches:
            out: list[list] = [[], [], [], [], [], []]
            for t in batch.column(1):
                t = t.as_py() or ""
                base = base_spans(t)
                more = random_spans(t, tokenizer, cfg, base)
                for k in range(3):
                    out[k].append(sum(s[1] == k for s in base))
                out[3].append(hashlib.sha256(name(base).encode()).hexdigest())
                out[4].append(name(sorted(base + more)))
                out[5].append(len(more))
            types = [pa.int64()] * 3 + [pa.string()] * 2 + [pa.int64()]
            cols = [pa.array(x, t) for x, t in zip(out, types, strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), *cols], ["doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans", "n_random"])

    schema = "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string, n_random long"
    return arrow_map(docs.selectExpr(f"cast(`{id_col}` as long) as doc_id", f"`{text}` as text"), run, schema)


def op6(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``secret_spans`` of all documents; nulls, repeats and empty tables as there."""
    from vecfloat import _tokenizer_assets as public

    return secret_spans(documents(spark, sf_dir), public.path("byte_bpe_50k.tiktoken"), public.PATTERN)
