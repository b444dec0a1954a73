"""Exact deduplication by a stateful stream.

A streaming aggregation keeps, for each content digest and without expiry, the stable identifier and
the content locator of the row that stays, with the size of its group. The state lives in the RocksDB
state store (on disk, with change logs in the shared folder), so a restarted stream carries on, and
a later ``ingest`` into the same folder meets the digests of all earlier ones. Partial aggregation
runs before the state shuffle: a digest held by a third of all rows reaches its state as one row from
each task. Equal digests are only a hit: every hit is compared with the full bytes its locator names,
and rows that turn out to differ are grouped by their text.
"""

from __future__ import annotations

from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

from vecfloat.llm._stage import discard, fresh, new_path, settled, stage
from vecfloat.scratch import file_system

_ROCKSDB = {
    "spark.sql.streaming.stateStore.providerClass": "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider",
    "spark.sql.streaming.stateStore.rocksdb.changelogCheckpointing.enabled": "true",
    # no preallocated files: many small stores would take megabytes each
    "spark.sql.streaming.stateStore.rocksdb.allowFAllocate": "false",
}


@contextmanager
def _disk_backed_state(spark: SparkSession):
    before = {k: spark.conf.get(k, None) for k in _ROCKSDB}
    for k, v in _ROCKSDB.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


class StreamDeduplicator:
    """Digest state below ``folder``; ``ingest`` adds a stream, ``groups`` reads the state's last word.

    A folder can be opened again later, by another session as well: the schema lies beside the updates.
    Without one the state lasts as long as the process.

    A stream has the columns ``digest`` (binary), ``id`` (long) and ``locator`` (any type with an
    order). Of equal digests the row with the largest (id, locator) stays; a null id loses to any.
    """

    def __init__(self, spark: SparkSession, folder: str | None = None):
        self.spark = spark
        self.folder = folder or new_path(spark, "dedup-state")

    def ingest(self, stream: DataFrame) -> None:
        """Run ``stream`` until it is exhausted."""
        state = stream.groupBy("digest").agg(
            F.max(F.struct("id", "locator")).alias("keep"),
            F.count(F.lit(1)).alias("group_size"),
        )
        schema = StructType(state.schema.fields + [StructField("batch", LongType())])
        self.spark.createDataFrame([], schema).write.mode("overwrite").parquet(f"{self.folder}/schema")
        out = f"{self.folder}/updates"

        def write(rows: DataFrame, batch: int) -> None:
            # one folder for each batch, overwritten when a batch is run again after a failure
            rows.withColumn("batch", F.lit(batch).cast("long")).write.mode("overwrite").parquet(f"{out}/{batch:08d}")

        with _disk_backed_state(self.spark):
            query = (
                state.writeStream.outputMode("update")
                .trigger(availableNow=True)
                .option("checkpointLocation", f"{self.folder}/checkpoint")
                .foreachBatch(write)
                .start()
            )
            query.awaitTermination()

    def groups(self) -> DataFrame:
        """digest, keep (id, locator), group_size: the last update of each digest; an error where nothing was ever ingested."""
        system, where = file_system(self.spark, f"{self.folder}/schema")
        if not system.exists(where):
            raise ValueError(f"nothing was ingested below {self.folder}")
        schema = self.spark.read.parquet(f"{self.folder}/schema").schema
        system, where = file_system(self.spark, f"{self.folder}/updates")
        if not system.exists(where):  # a stream without rows
            updates = self.spark.createDataFrame([], schema)
        else:
            updates = self.spark.read.schema(schema).option("recursiveFileLookup", "true").parquet(f"{self.folder}/updates")
        last = updates.groupBy("digest").agg(F.max(F.struct("batch", "keep", "group_size")).alias("last"))
        return last.select("digest", "last.keep", "last.group_size")


def content_digest(text: str = "text") -> Column:
    """SHA-256 of the text's UTF-8 bytes as 32 bytes; a null text counts as empty."""
    return F.unhex(F.sha2(F.coalesce(F.col(text), F.lit("")).cast("binary"), 256))


def exact_duplicates(docs: DataFrame, id_col: str = "doc_id", text: str = "text", locator: Column | None = None) -> DataFrame:
    """One row per row of ``docs``: doc_id, keep_id, group_size, kept, text_sha256.

    ``locator`` finds a row again when ``docs`` is read again (default: its id). A null text is equal
    to an empty one. Of equal texts the row with the largest id stays; rows with a null id stay only
    where their group has no other, and then have keep_id null. Rows that repeat both id and text are
    one row read twice: all of them are marked kept, as no id tells them apart. Extra columns of
    ``docs`` are left out. An empty table gives an empty result.
    """
    spark = docs.sparkSession
    rows = docs.select(
        F.col(id_col).cast("long").alias("id"),
        (locator if locator is not None else F.struct(F.col(id_col).cast("long").alias("id"))).alias("locator"),
        F.coalesce(F.col(text), F.lit("")).alias("text"),
    ).withColumn("digest", content_digest())
    keys = stage(rows.drop("text"), "dedup-keys")

    state = StreamDeduplicator(spark)
    state.ingest(spark.readStream.schema(keys.schema).parquet(keys._written_at))
    groups = stage(state.groups(), "dedup-groups")

    # hits, with their bytes: only rows of groups of two or more leave this join
    repeated = groups.where("group_size > 1").select("digest", "keep")
    hits = stage(
        rows.hint("merge").join(repeated, "digest").withColumn("keeper", F.struct("id", "locator").eqNullSafe(F.col("keep"))),
        "dedup-hits",
    )
    # written first, so that Spark can split a hot digest of the join
    kept_bytes = stage(hits.where("keeper").select("digest", F.col("text").alias("kept_text")).dropDuplicates(["digest"]), "dedup-kept")
    differ = stage(
        hits.where("not keeper").hint("merge").join(kept_bytes, "digest").where(F.col("text") != F.col("kept_text")).select("digest", "id", "locator", "text"),
        "dedup-differ",
    )
    out = keys.hint("merge").join(groups, "digest")
    if differ.isEmpty():
        discard(hits, kept_bytes, differ)
        return out.select(
            F.col("id").alias("doc_id"),
            F.col("keep.id").alias("keep_id"),
            "group_size",
            F.col("id").eqNullSafe(F.col("keep.id")).alias("kept"),
            F.lower(F.hex("digest")).alias("text_sha256"),
        )
    own = differ.groupBy("digest", "text").agg(F.max(F.struct("id", "locator")).alias("own_keep"), F.count(F.lit(1)).alias("own_size"))
    own = differ.select("digest", "id", "locator", "text").join(own, ["digest", "text"]).drop("text")
    fewer = differ.groupBy("digest").agg(F.count(F.lit(1)).alias("moved"))
    out = out.join(own, ["digest", "id", "locator"], "left").join(fewer, "digest", "left")
    keep = F.coalesce(F.col("own_keep"), F.col("keep"))
    return out.select(
        F.col("id").alias("doc_id"),
        keep.getField("id").alias("keep_id"),
        F.coalesce(F.col("own_size"), F.col("group_size") - F.coalesce(F.col("moved"), F.lit(0))).alias("group_size"),
        F.col("id").eqNullSafe(keep.getField("id")).alias("kept"),
        F.lower(F.hex("digest")).alias("text_sha256"),
    )


def deduplicated(docs: DataFrame) -> DataFrame:
    """``docs`` without the rows whose text another row with a larger doc_id has.

    All columns stay; rows that repeat doc_id and text leave one row.
    """
    kept_id, kept_sha, copies, sha = fresh(docs.columns, "kept_id", "kept_sha", "copies", "sha")
    verdict = exact_duplicates(docs).where("kept").groupBy(F.col("doc_id").alias(kept_id), F.col("text_sha256").alias(kept_sha)).agg(F.count(F.lit(1)).alias(copies))
    verdict = stage(verdict, "dedup-verdict")
    marked = docs.withColumn(sha, F.sha2(F.coalesce(F.col("text"), F.lit("")).cast("binary"), 256))
    same = marked["doc_id"].cast("long").eqNullSafe(verdict[kept_id]) & (marked[sha] == verdict[kept_sha])
    left = marked.join(verdict, same, "left_semi")
    if not verdict.where(F.col(copies) > 1).isEmpty():
        left = left.dropDuplicates([sha])
    return left.drop(sha)


def op10(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``exact_duplicates`` of all documents, found again by file and row; nulls, repeats and empty tables as there."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    docs = docs.select("doc_id", "text", F.struct(F.col("_metadata.file_path").alias("file"), F.col("_metadata.row_index").alias("row")).alias("at"))
    return settled(spark, lambda: exact_duplicates(docs, locator=F.col("at")), "dedup-classes")


OP10_SQL = """
SELECT doc_id, max(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size,
       doc_id = max(doc_id) OVER w AS kept, sha256(coalesce(text, '')) AS text_sha256
FROM documents WINDOW w AS (PARTITION BY coalesce(text, ''))
"""
