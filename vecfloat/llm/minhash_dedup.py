"""Near duplicates by MinHash: universal hash minima, banding, verification, connected components.

1. Each text becomes its set of distinct word shingles (64-bit hashes); equal sets are one node, so
   a group of copies costs one row however large it is.
2. A node's minima under many universal hash functions are cut into bands; nodes that share a band are
   in one bucket. Each bucket picks a centre by hash, another one in each band, and pairs it with its
   members: no bucket emits all pairs.
3. Pairs whose sizes allow the similarity and whose signatures make it likely are confirmed on the
   full sets, and confirmed links become components.
4. Buckets whose members are then in one component are done. In the others, pairs across components
   are compared by longer signatures in blocks of bounded size: what lies outside a bucket's largest
   component against all of it, each pair in the first band it shares. What passes is confirmed like the
   rest, so no link depends on the choice of centres.

Rows are told apart by a key written beside them, as ids may be null or repeat.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from vecfloat.llm._chunks import by_bytes
from vecfloat.llm._stage import arrow_map, discard, documents, fresh, settled, stage
from vecfloat.llm._words import M1, mixed, window_hashes, word_hashes
from vecfloat.llm.components import components

@dataclass(frozen=True)
class NearConfig:
    """Two texts are linked when 100 * common >= percent * union of their shingle sets.

    With r rows a band and b bands a pair of similarity 0.8 shares no band with probability
    (1 - 0.8**r)**b, 1.5e-5 here. ``minima`` is the length of the longer signatures; ``deviations`` is how
    many standard deviations below the limit a signature may estimate.
    """

    words: int = 5
    percent: int = 80
    rows: int = 5
    bands: int = 28
    minima: int = 1024
    deviations: float = 4.6
    block: int = 256
    seed: int = 7


def shingle_sets(texts: list[str], words: int) -> Iterator[np.ndarray]:
    """The sorted distinct shingle hashes of each text, ASCII letters lower-cased, words cut at ASCII white space."""
    for text in texts:
        yield np.unique(window_hashes(word_hashes(text.encode().lower()), words))


def _hashes(cfg: NearConfig) -> tuple[np.ndarray, np.ndarray]:
    """Factors and terms of all hash functions; the first rows * bands of them make the bands."""
    rng = np.random.default_rng(cfg.seed)
    a, b = rng.integers(0, 1 << 32, (2, cfg.minima, 1), dtype=np.uint32)
    return a | np.uint32(1), b


def _least(cfg: NearConfig, k: int) -> float:
    """How many of ``k`` minima two linked sets share at least, but for a chance in some hundred thousands."""
    limit = cfg.percent / 100
    return k * (limit - cfg.deviations * (limit * (1 - limit) / k) ** 0.5)


def _signature(x: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    low = (x >> np.uint64(32)).astype(np.uint32)
    out = None
    for start in range(0, len(low), 1024):
        part = (a * low[start : start + 1024] + b).min(axis=1)
        out = part if out is None else np.minimum(out, part)
    return out


def signatures(rows: DataFrame, cfg: NearConfig) -> DataFrame:
    """row, doc_id, n (set size), digest of the set, band keys and the low bytes of all minima for ``rows`` (row, doc_id, text); no keys where n is 0."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a, b = (h[: cfg.rows * cfg.bands] for h in _hashes(cfg))
        band = np.arange(cfg.bands, dtype=np.uint64)
        for batch in batches:
            keys, ids, texts = batch.column(0), batch.column(1), [t or "" for t in batch.column(2).to_pylist()]
            for part in by_bytes(texts):
                n, digests, bands, low = [], [], [], []
                for x in shingle_sets(texts[part], cfg.words):
                    n.append(len(x))
                    digests.append(hashlib.blake2b(x.tobytes(), digest_size=16).digest())
                    if not len(x):
                        bands.append(None)
                        low.append(None)
                        continue
                    s = _signature(x, a, b)
                    key = band + np.uint64(1)
                    for row in s.reshape(cfg.bands, cfg.rows).T:
                        key = mixed((key + row) * M1)
                    bands.append(key.view(np.int64))
                    low.append((s & np.uint32(255)).astype(np.uint8).tobytes())
                cols = [keys[part], ids[part], pa.array(n, pa.int64()), pa.array(digests, pa.binary()), pa.array(bands, pa.list_(pa.int64())), pa.array(low, pa.binary())]
                yield pa.RecordBatch.from_arrays(cols, ["row", "doc_id", "n", "digest", "bands", "low"])

    schema = "row long, doc_id long, n long, digest binary, bands array<bigint>, low binary"
    return arrow_map(rows.select("row", "doc_id", "text"), run, schema)


def _sizes_allow(percent: int, a: str, b: str):
    return F.least(a, b) * 100 >= F.greatest(a, b) * percent


def _likely(pairs: DataFrame, nodes: DataFrame, cfg: NearConfig) -> DataFrame:
    """Pairs whose signatures estimate at least the limit less the slack."""
    sides = [nodes.select(F.col("rep").alias(x), F.col("low").alias(f"low_{x}")) for x in "ab"]
    both = pairs.select("a", "b").hint("merge").join(sides[0], "a").hint("merge").join(sides[1], "b").select("a", "b", "low_a", "low_b")
    least = _least(cfg, cfg.rows * cfg.bands)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        k = cfg.rows * cfg.bands
        for batch in batches:
            if batch.num_rows:
                x, y = (np.frombuffer(b"".join(batch.column(c).to_pylist()), np.uint8).reshape(-1, k) for c in (2, 3))
                keep = (x == y).sum(axis=1) >= least
                yield pa.RecordBatch.from_arrays([batch.column(c).filter(pa.array(keep)) for c in (0, 1)], ["a", "b"])

    return arrow_map(both, run, "a long, b long")


def _confirmed(pairs: DataFrame, texts: DataFrame, cfg: NearConfig) -> DataFrame:
    """u, v: pairs that are linked by their full sets."""
    sides = [texts.select(F.col("row").alias(x), F.col("text").alias(f"text_{x}")) for x in "ab"]
    both = pairs.hint("merge").join(sides[1], "b").hint("merge").join(sides[0], "a").select("a", "b", "text_a", "text_b")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, known = None, None  # pairs come sorted by a
        for batch in batches:
            a, b = batch.column(0), batch.column(1)
            keep = []
            for i, (ta, tb) in enumerate(zip(batch.column(2), batch.column(3), strict=True)):
                if a[i] != last:
                    last, known = a[i], next(shingle_sets([ta.as_py() or ""], cfg.words))
                other = next(shingle_sets([tb.as_py() or ""], cfg.words))
                common = len(np.intersect1d(known, other, assume_unique=True))
                keep.append(common > 0 and 100 * common >= cfg.percent * (len(known) + len(other) - common))
            mask = pa.array(keep, pa.bool_())
            yield pa.RecordBatch.from_arrays([a.filter(mask), b.filter(mask)], ["u", "v"])

    return arrow_map(both, run, "u long, v long").distinct()


def _long_signatures(texts: DataFrame, cfg: NearConfig) -> DataFrame:
    """row and the low bytes of all minima of its text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a, b = _hashes(cfg)
        for batch in batches:
            sets = shingle_sets([t or "" for t in batch.column(1).to_pylist()], cfg.words)
            low = [(_signature(x, a, b) & np.uint32(255)).astype(np.uint8).tobytes() if len(x) else None for x in sets]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(low, pa.binary())], ["row", "low"])

    return arrow_map(texts.select("row", "text"), run, "row long, low binary").where("low is not null")


def _across(members: DataFrame, cfg: NearConfig) -> DataFrame:
    """a, b: likely pairs across components within the buckets of ``members`` (band, place, rep, n, root, low, size).

    Pairs that matter have a member outside the largest component of their bucket. So the bucket is cut
    into blocks of about ``block`` members, the ones outside into blocks of their own, and each two blocks
    meet in a unit of at most twice that size: of s members with o outside, s * ceil(o / block) +
    o * ceil(s / block) rows are dealt out. A pair counts in the first band whose minima (low bytes) it shares,
    so it comes out once.
    """
    ranked = members.groupBy("band", "root").agg(F.count(F.lit(1)).alias("c")).groupBy("band").agg(F.max(F.struct("c", "root")).alias("most"))
    ranked = stage(ranked.select(F.col("band").alias("_band"), F.col("most.root").alias("main"), F.col("most.c").alias("inside")), "near-main")
    sized = members.hint("merge").join(ranked, F.col("band") == F.col("_band"))
    blocks, others = (F.ceil(F.col(x) / cfg.block).cast("int") for x in ("size", "beyond"))
    sized = sized.withColumn("beyond", F.col("size") - F.col("inside")).withColumn("blocks", blocks).withColumn("others", others).withColumn("outside", F.col("root") != F.col("main"))
    block, other = F.pmod(F.xxhash64("rep"), "blocks").cast("int"), F.pmod(F.xxhash64("rep", F.lit(1)), "others").cast("int")
    columns = ["band", "i", "j", "probe", "outside", "rep", "n", "root", "place", "low"]
    every = sized.withColumn("i", block).withColumn("j", F.explode(F.sequence(F.lit(0), F.col("others") - 1))).withColumn("probe", F.lit(False))
    probes = sized.where("outside").withColumn("j", other).withColumn("i", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).withColumn("probe", F.lit(True))
    units = every.select(*columns).unionByName(probes.select(*columns)).repartition("band", "i", "j").sortWithinPartitions("band", "i", "j")
    k, least, percent = cfg.rows * cfg.bands, _least(cfg, cfg.minima), cfg.percent

    def pairs(parts: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        unit = pa.concat_batches(parts)
        probe, outside = (np.asarray(unit.column(c)) for c in (3, 4))
        rep, n, root = (unit.column(c).to_numpy() for c in (5, 6, 7))
        place = unit.column(8)[0].as_py()
        low = np.frombuffer(b"".join(unit.column(9).to_pylist()), np.uint8).reshape(len(rep), -1)
        bands = low[:, :k].reshape(len(rep), cfg.bands, cfg.rows)[:, :place]
        own = np.flatnonzero(~probe)
        a, b = [], []
        for i in np.flatnonzero(probe):
            c = own[(root[own] != root[i]) & (np.minimum(n[own], n[i]) * 100 >= np.maximum(n[own], n[i]) * percent) & (~outside[own] | (rep[own] > rep[i]))]  # two outside ones meet once
            c = c[(low[c] == low[i]).sum(axis=1) >= least]
            c = c[~(bands[c] == bands[i]).all(axis=2).any(axis=1)]
            a.append(np.minimum(rep[c], rep[i]))
            b.append(np.maximum(rep[c], rep[i]))
        if a:
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(a)), pa.array(np.concatenate(b))], ["a", "b"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        unit, held = None, []
        for batch in batches:
            if not batch.num_rows:
                continue
            keys = np.stack([batch.column(c).to_numpy().astype(np.int64) for c in range(3)])
            edges = [0, *(np.flatnonzero((keys[:, 1:] != keys[:, :-1]).any(axis=0)) + 1).tolist(), batch.num_rows]
            for start, end in zip(edges[:-1], edges[1:], strict=True):
                this = tuple(keys[:, start].tolist())
                if this != unit and held:
                    yield from pairs(held)
                    held = []
                unit = this
                held.append(batch.slice(start, end - start))
        if held:
            yield from pairs(held)

    return arrow_map(units, run, "a long, b long").distinct()


def _classed(rows: DataFrame, cfg: NearConfig) -> DataFrame:
    """row, doc_id, n_shingles, component_id, kept for written ``rows`` (row, doc_id, text), whose row is unique."""
    signed = stage(signatures(rows, cfg), "near-signatures")
    keys = stage(signed.select("row", "doc_id", "n", "digest"), "near-keys")
    least = F.min(F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "row"))  # rows with an id go first
    nodes = signed.where("n > 0").groupBy("digest").agg(least.alias("least"), F.first("n").alias("n"), F.first("bands").alias("bands"), F.first("low").alias("low"))
    nodes = stage(nodes.select("digest", F.col("least.row").alias("rep"), F.col("least.doc_id").alias("rep_id"), "n", "bands", "low"), "near-nodes")
    discard(signed)
    placed = nodes.select("rep", "n", F.posexplode("bands").alias("place", "band"))
    centre = F.min(F.struct(F.xxhash64("band", "rep").alias("h"), "rep", "n")).alias("centre")
    buckets = placed.groupBy("band").agg(F.count(F.lit(1)).alias("size"), centre).where("size > 1")
    buckets = buckets.select("band", "size", F.col("centre.rep").alias("centre"), F.col("centre.n").alias("centre_n"))
    members = stage(placed.hint("merge").join(buckets, "band"), "near-members")

    wanted = members.select(F.col("rep").alias("_id")).distinct()
    source = rows.select("row", "text")
    texts = stage(source.hint("merge").join(wanted, source["row"] == wanted["_id"], "left_semi"), "near-texts")

    star = members.where("rep <> centre").where(_sizes_allow(cfg.percent, "n", "centre_n"))
    star = star.select(F.least("rep", "centre").alias("a"), F.greatest("rep", "centre").alias("b")).distinct()
    tried = stage(_likely(star, nodes, cfg), "near-pairs")
    edges = stage(_confirmed(tried, texts, cfg), "near-links")
    roots = components(edges)
    discard(edges)

    rooted = members.hint("merge").join(roots, members["rep"] == roots["node"], "left").withColumn("root", F.coalesce("root", "rep"))
    rooted = stage(rooted.select("band", "place", "rep", "n", "size", "root"), "near-rooted")
    discard(members)
    open_ = rooted.where("size > 2").groupBy("band").agg(F.min("root").alias("r0"), F.max("root").alias("r1")).where("r0 <> r1").select("band")
    open_ = stage(open_, "near-open-bands")  # written, so that Spark can split a hot band of the join
    left = stage(rooted.hint("merge").join(open_, "band"), "near-open")
    discard(rooted, open_)
    again = left.select(F.col("rep").alias("_id")).distinct()
    longer = stage(_long_signatures(texts.hint("merge").join(again, texts["row"] == again["_id"], "left_semi"), cfg), "near-longer")
    likely = _across(left.hint("merge").join(longer, left["rep"] == longer["row"]), cfg)
    more = stage(likely.hint("merge").join(tried, ["a", "b"], "left_anti"), "near-pairs")
    if not more.isEmpty():
        known = roots.select(F.col("node").alias("u"), F.col("root").alias("v"))
        roots = components(known.unionByName(_confirmed(more, texts, cfg)))
    discard(left, longer, tried, more, texts)

    # each component is named by its least id, and that id's row stands for it
    linked = roots.unionByName(roots.select(F.col("root").alias("node"), "root").distinct())
    linked = stage(linked.hint("merge").join(nodes.select(F.col("rep").alias("node"), "rep_id"), "node"), "near-linked")
    least = F.min(F.struct(F.col("rep_id").isNull().alias("no_id"), "rep_id", "node")).alias("least")
    named = stage(linked.groupBy("root").agg(least).select("root", F.col("least.rep_id").alias("name"), F.col("least.node").alias("stands")), "near-named")
    by_root = named
    named = stage(linked.select("node", "root").hint("merge").join(by_root, "root").select("node", "name", "stands"), "near-names")
    discard(linked, by_root)

    classed = keys.hint("merge").join(nodes.select("digest", "rep", "rep_id"), "digest", "left").hint("merge").join(named, F.col("rep") == F.col("node"), "left")
    component = F.when(F.col("stands").isNotNull(), F.col("name")).when(F.col("rep").isNotNull(), F.col("rep_id")).otherwise(F.col("doc_id"))
    kept = F.col("row") == F.coalesce("stands", "rep", "row")
    return classed.select("row", "doc_id", F.col("n").alias("n_shingles"), component.alias("component_id"), kept.alias("kept"))


def near_duplicates(docs: DataFrame, cfg: NearConfig = NearConfig(), id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per row of ``docs``: doc_id, n_shingles, component_id (least doc_id reachable), kept.

    A null or empty text, and one of white space, has no shingles and is linked with nothing: its
    component is its own id. A text of fewer words than a shingle has the whole sequence as its one
    shingle. A null id is never a component's id unless the group has no other. Rows that repeat an id,
    or have none, are classed each by its own text, and one row of each component is kept: one with its
    id, or without an id where none has one. An empty table gives an empty result; extra columns are left out.
    """
    rows = docs.select(F.monotonically_increasing_id().alias("row"), F.expr(f"cast(`{id_col}` as long)").alias("doc_id"), F.expr(f"`{text}`").alias("text"))
    return _classed(stage(rows, "near-rows"), cfg).drop("row")


def near_deduplicated(docs: DataFrame, cfg: NearConfig = NearConfig()) -> DataFrame:
    """``docs``, all its columns, without the rows that another row of their component stands for.

    Texts without words (null, empty, white space) are linked with nothing and all stay; rows are told
    apart whatever their ids, so of repeated rows one stays; an empty table gives an empty one; columns
    of any name are carried along.
    """
    key, gone_key = fresh(docs.columns, "row_key", "gone_key")
    rows = stage(docs.withColumn(key, F.monotonically_increasing_id()), "near-rows")
    classed = _classed(rows.select(F.col(key).alias("row"), F.col("doc_id").cast("long").alias("doc_id"), "text"), cfg)
    gone = stage(classed.where("not kept").select(F.col("row").alias(gone_key)), "near-gone")
    return rows.hint("merge").join(gone, rows[key] == gone[gone_key], "left_anti").drop(key)


def op1(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``near_duplicates`` of all documents by four words; nulls, repeats and empty tables as there."""
    return settled(spark, lambda: near_duplicates(documents(spark, sf_dir), NearConfig(words=4)), "near-classes")
