"""Mixing sources to target weights by pivotal rounding, in DataFrame functions only.

Each document of a source is to be taken target / size times on average, a whole number plus a
fraction. Fractions are rounded in pairs: of two, mass moves at random from one to the other until one
of them is 0 or 1, and the other carries on, so the sum of a source never changes and every document
keeps its expected count. Pairs are made inside small blocks of documents of one source and like
size, so the words taken stay near the target, and what is left of each block goes up a reduction
tree of fixed fan-in; the last one of a source is rounded by a toss.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from vecfloat.llm._stage import documents, fresh, placed, settled, stage

WORD = r"[^\x20\x09-\x0D]+"


def word_count(text: str = "text") -> Column:
    return F.regexp_count(F.coalesce(F.col(text), F.lit("")), F.lit(WORD)).cast("long")


def source_targets(sizes: DataFrame, weights=(3, 1, 2), share: float = 1.5, cap: float = 2.0) -> DataFrame:
    """source, source_size -> source, source_size, target.

    Sources in code point order, null last, take the weights in turn and share ``share`` times the sum
    of all sizes; a target stops at ``cap`` times its source's size and the excess goes to the others
    by weight. One row per source: the windows below run over sources, not documents, in one task, as
    their sorted order makes the water level; some millions of sources fit.
    """
    ranked = Window.orderBy(F.col("source").asc_nulls_last())
    filled = Window.orderBy("full_at", "rank")
    turn = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.col("rank") - 1) % len(weights) + 1)
    most = F.col("source_size") * cap
    level = (F.col("total") - F.col("full_before")) / F.col("weight_left")
    return (
        sizes.withColumn("rank", F.row_number().over(ranked))
        .withColumn("weight", turn)
        .withColumn("total", F.sum("source_size").over(Window.partitionBy()) * share)
        .withColumn("full_at", most / F.col("weight"))
        .withColumn("full_before", F.sum(most).over(filled) - most)
        .withColumn("weight_left", F.sum("weight").over(Window.orderBy(F.desc("full_at"), F.desc("rank"))))
        .withColumn("level", F.when(F.col("full_at") > level, level))
        .withColumn("level", F.max("level").over(Window.partitionBy()))
        .select("source", "source_size", F.coalesce(F.least(most, F.col("level") * F.col("weight")), most).alias("target"))
    )


def _toss(seed: int, depth: int, a: Column, b: Column) -> Column:
    """A number in [0, 1) that depends on the two documents alone."""
    mixed = F.xxhash64(F.lit(seed), F.lit(depth), a.getField("h"), a.getField("doc_id"), b.getField("h"), b.getField("doc_id"))
    return F.shiftrightunsigned(mixed, 11).cast("double") * F.lit(2.0**-53)


def _rounded(seed: int, depth: int, block: Column) -> Column:
    """Fold a block: ``carry``, the one document with a fraction left, and ``done``, the others with ``up`` 0 or 1."""

    def with_fraction(x: Column, f: Column) -> Column:
        return x.withField("fraction", f)

    def decided(x: Column, up: Column) -> Column:
        return F.struct(x.getField("item").alias("item"), up.alias("up"))

    def step(acc: Column, x: Column) -> Column:
        c = acc.getField("carry")
        p, q = c.getField("fraction"), x.getField("fraction")
        both = p + q
        over = both >= 1
        # under 1 the winner takes all the mass; from 1 on the winner is full and the other keeps the rest
        x_wins = _toss(seed, depth, c, x) * F.when(over, 2 - both).otherwise(both) < F.when(over, 1 - p).otherwise(q)
        rest = F.when(over, both - 1).otherwise(both)
        out_is_x = x_wins == over  # a full winner is decided, and so is an emptied loser
        out, stays = F.when(out_is_x, x).otherwise(c), F.when(out_is_x, c).otherwise(x)
        return F.struct(
            with_fraction(stays, rest).alias("carry"),
            F.concat(acc.getField("done"), F.array(decided(out, over.cast("int")))).alias("done"),
        )

    first = F.element_at(block, 1)
    none = F.filter(F.array(decided(first, F.lit(0))), lambda _: F.lit(False))
    return F.aggregate(F.slice(block, 2, F.size(block)), F.struct(first.alias("carry"), none.alias("done")), step)


def rounded_copies(groups: DataFrame, seed: int, fan_in: int = 128) -> DataFrame:
    """doc_id, source, size, rows, source_size, target -> the same and ``copies`` of all rows together.

    ``fan_in`` bounds a block at about so many entries, at every level of the tree.
    """
    expected = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size") * F.col("rows")).otherwise(0.0)
    whole = F.floor(expected)
    item = F.struct("doc_id", "source", "size", "rows", "source_size", "target", whole.alias("whole"))
    entries = groups.select(
        F.col("source"),
        F.floor(F.log2(F.col("size") + 1) * 8).cast("int").alias("like"),
        F.xxhash64("doc_id", "source", "size").alias("h"),
        item.alias("item"),
        (expected - whole).alias("fraction"),
    )
    settled = entries.where("fraction = 0").select("item", F.lit(0).alias("up"))
    n = groups.count()
    blocks = max(1, math.ceil(n / fan_in))
    leaf = F.struct("like", F.col("item.size").alias("size"), "h", F.col("item.doc_id").alias("doc_id"), "item", "fraction")
    waiting = entries.where("fraction > 0").select("source", "like", F.pmod("h", F.lit(blocks)).alias("block"), leaf.alias("entry"))
    parts, depth, levels = [settled], 0, 1 + math.ceil(math.log(blocks, fan_in) - 1e-9) if blocks > 1 else 1
    while True:
        last = depth == levels
        keys = ["source"] if last else ["source", "like", "block"]
        folded = waiting.groupBy(*keys).agg(F.array_sort(F.collect_list("entry")).alias("entries"))
        folded = stage(folded.select(*keys, _rounded(seed, depth, F.col("entries")).alias("out")).select(*keys, "out.*"), f"mix-level{depth}")
        parts.append(folded.select(F.explode("done").alias("d")).select("d.item", "d.up"))
        if last:
            carry = folded.select("carry")
            up = (_toss(seed, depth + 1, F.col("carry"), F.col("carry")) < F.col("carry.fraction")).cast("int")
            parts.append(carry.select("carry.item", up.alias("up")))
            break
        waiting = folded.select("source", "like", F.floor(F.col("block") / fan_in).alias("block"), F.col("carry").alias("entry"))
        depth += 1
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.select("item.*", "up").withColumn("copies", F.col("whole") + F.col("up")).drop("whole", "up")


def mixed(docs: DataFrame, weights=(3, 1, 2), share: float = 1.5, cap: float = 2.0, seed: int = 20231, fan_in: int = 128) -> DataFrame:
    """Per group of rows alike in doc_id, source and size: ``rows``, size, source_size, target, copies.

    A null text has size 0; sizes of 0, and sources of nothing else, are taken 0 times. A null source
    is a source of its own, after the others. Rows that repeat are one group and share its copies. An
    empty table gives an empty result; extra columns are left out.
    """
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("source").cast("string").alias("source"), word_count().alias("size"))
    groups = stage(rows.groupBy("doc_id", "source", "size").agg(F.count(F.lit(1)).alias("rows")), "mix-sizes")
    sizes = groups.groupBy("source").agg(F.sum(F.col("size") * F.col("rows")).alias("source_size"))
    targets = stage(source_targets(sizes, weights, share, cap), "mix-targets")
    named = targets.withColumnRenamed("source", "_source")
    groups = groups.hint("merge").join(named, groups["source"].eqNullSafe(named["_source"])).drop("_source")
    return rounded_copies(groups, seed, fan_in)


def mixture(docs: DataFrame, **kwargs) -> DataFrame:
    """One row per row of ``docs``: doc_id, size, source_size, target, taken, copies."""
    turn = F.explode(F.sequence(F.lit(1).cast("long"), F.col("rows"))).alias("turn")
    each = mixed(docs, **kwargs).select("*", turn)
    copies = F.expr("copies div rows + if(turn <= copies % rows, 1, 0)").cast("long")
    return each.select("doc_id", "size", "source_size", "target", (F.col("size") * copies).alias("taken"), copies.alias("copies"))


def mixed_documents(docs: DataFrame, **kwargs) -> DataFrame:
    """``docs``, all its columns, with each row as often as the mix takes it.

    Rows of size 0 (null, empty, white space) go, as the mix takes none of their words. Rows alike in
    doc_id, source and size share the copies of their group by turns, counted within written ranges in
    the order of all columns, so that a task run again hands out the same. An empty table gives an empty one.
    """
    names = fresh(docs.columns, "mix_id", "mix_source", "mix_size", "mix_rows", "mix_copies", "mix_words", "mix_turn", "mix_each", "mix_copy", "mix_hash")
    id_, source, size, rows, copies, words, turn, each, copy, whole = names
    old = ("doc_id", "source", "size", "rows", "copies")
    taken = mixed(docs, **kwargs).select(*[F.col(a).alias(b) for a, b in zip(old, names[:5], strict=True)]).where((F.col(copies) > 0) & (F.col(size) > 0))
    taken = stage(taken, "mix-taken")
    keyed = docs.withColumn(words, word_count())
    same = keyed["doc_id"].cast("long").eqNullSafe(taken[id_]) & keyed["source"].cast("string").eqNullSafe(taken[source]) & (keyed[words] == taken[size])
    joined = keyed.hint("merge").join(taken, same)
    alone = joined.where(F.col(rows) == 1).withColumn(each, F.col(copies))
    if not taken.where(F.col(rows) > 1).isEmpty():
        several = joined.where(F.col(rows) > 1).withColumn(whole, F.xxhash64(*[F.col(f"`{c}`") for c in docs.columns]))
        several = placed(several, [id_, source, size], [whole], turn, "mix-several")
        several = several.withColumn(each, F.expr(f"{copies} div {rows} + if({turn} <= {copies} % {rows}, 1, 0)")).drop(whole, turn)
        alone = alone.unionByName(several)
    repeated = alone.where(F.col(each) > 0).withColumn(copy, F.explode(F.sequence(F.lit(1).cast("long"), F.col(each))))
    return repeated.select(*[F.col(f"`{c}`") for c in docs.columns])


def op2(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``mixture`` of all documents; nulls, repeats and empty tables as in ``mixed``."""
    return settled(spark, lambda: mixture(documents(spark, sf_dir)), "mix-result")
