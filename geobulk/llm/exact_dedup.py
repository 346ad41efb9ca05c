"""Exact deduplication with a keyed streaming state.

Texts are equal when identical after lower-casing A-Z. One scan writes (digest, id, content locator) of every row; a
stream with a disk-backed state store and no expiry folds them into one state row a digest: the largest id with the locator
of its content, and the number of rows. Later deliveries can go on from the same checkpoint. The full bytes of the rows whose
digest was hit more than once, and of no others, are fetched by their locators and counted by (digest, text), pre-aggregated
before the shuffle; should a digest hold different texts, its rows are grouped by the texts themselves.

What is joined to the rows are the digests with more than one row; they are broadcast where their number allows it, else the
join can be split where one digest holds much of the rows.

Defined results: a null text equals an empty one; of rows with the same text and the same largest id, the one latest by
file and row stays; null ids lose to others; an empty table gives an empty table; extra columns, whatever their names, are
carried or ignored.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import ascii_lower, columns_of, materialise, scratch_path, whole_text, with_locator

STATE_STORE = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"
#: Digests, with what belongs to each, that may be broadcast: some 200 bytes each.
BROADCAST_DIGESTS = 100_000


def sha256(text: Column) -> Column:
    return F.sha2(text, 256)


def few(table: DataFrame) -> DataFrame:
    return F.broadcast(table) if table.count() <= BROADCAST_DIGESTS else table


def fold_stream(spark: SparkSession, path: str, schema, checkpoint: str) -> DataFrame:
    """Run the stream over the digest files of ``path`` until they are used up; the state as a table."""
    own = spark.newSession()
    own.conf.set("spark.sql.streaming.stateStore.providerClass", STATE_STORE)
    # Without this each store preallocates 4 MB of manifest, whatever it holds.
    own.conf.set("spark.sql.streaming.stateStore.rocksdb.allowFAllocate", "false")
    # The stores of an executor share one bound of native memory.
    own.conf.set("spark.sql.streaming.stateStore.rocksdb.boundedMemoryUsage", "true")
    own.conf.set("spark.sql.streaming.stateStore.rocksdb.maxMemoryUsageMB", "128")
    own.conf.set("spark.sql.shuffle.partitions", spark.conf.get("spark.sql.shuffle.partitions"))
    arriving = own.readStream.schema(schema).parquet(path)
    state = arriving.groupBy("digest").agg(F.max(F.struct("doc_id", "file", "row")).alias("keeper"), F.count(F.lit(1)).alias("n"))
    query = state.writeStream.outputMode("update").format("noop").option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.format("statestore").load(checkpoint)


def resolve(docs: DataFrame, digest: Callable[[Column], Column] = sha256) -> tuple[DataFrame, DataFrame]:
    """(``docs`` with __file and __row, one row each with doc_id, digest, file, row, keep_id, group_size, kept)."""
    spark = docs.sparkSession
    located, file, row = with_locator(docs)
    path = scratch_path(spark, "digests")
    text = ascii_lower(whole_text())
    wanted = located.select("doc_id", digest(text).alias("digest"), F.col(file).alias("file"), F.col(row).alias("row"))
    wanted.write.parquet(path)
    rows = spark.read.schema(wanted.schema).parquet(path)
    raw = fold_stream(spark, path, wanted.schema, scratch_path(spark, "state"))
    fields = raw.schema["value"].dataType.names
    state = raw.select(F.col("key.digest").alias("digest"), F.col(f"value.{fields[0]}").alias("keeper"), F.col(f"value.{fields[1]}").alias("n"))
    hit = few(materialise(state.where("n > 1"), "hits"))
    # The bytes behind the hits, by their locators.
    places = rows.join(hit.select("digest"), "digest").select("file", "row", "digest")
    placed = located.select(F.col(file).alias("file"), F.col(row).alias("row"), F.col("doc_id"), text.alias("text"))
    own = placed.join(few(materialise(places, "places")), ["file", "row"])
    texts = own.groupBy("digest", "text").agg(F.max(F.struct("doc_id", "file", "row")).alias("keeper"), F.count(F.lit(1)).alias("n"))
    clash = materialise(texts.groupBy("digest").agg(F.count(F.lit(1)).alias("k")).where("k > 1").select("digest"), "clash")
    keeps = [
        F.when(F.col("n").isNull(), F.col("doc_id")).otherwise(F.col("keeper.doc_id")).alias("keep_id"),
        F.coalesce("n", F.lit(1)).cast("long").alias("group_size"),
        (F.col("n").isNull() | ((F.col("file") == F.col("keeper.file")) & (F.col("row") == F.col("keeper.row")))).alias("kept"),
    ]
    if clash.isEmpty():
        return located, rows.join(hit, "digest", "left").select("doc_id", "digest", "file", "row", *keeps)
    told = own.join(clash, "digest").join(texts, ["digest", "text"]).select("file", "row", "keeper", "n")
    sure = rows.join(clash, "digest", "left_anti").join(hit, "digest", "left").select("doc_id", "digest", "file", "row", *keeps)
    return located, sure.unionByName(rows.join(told, ["file", "row"]).select("doc_id", "digest", "file", "row", *keeps))


def report(docs: DataFrame) -> DataFrame:
    return resolve(docs.select("doc_id", "text"))[1].select("doc_id", "keep_id", "group_size", "kept", F.col("digest").alias("text_sha256"))


def deduplicate(docs: DataFrame) -> DataFrame:
    """The rows that stay, with the columns of ``docs``."""
    located, verdict = resolve(docs)
    file, row = located.columns[-2:]
    gone = few(materialise(verdict.where("NOT kept").select(F.col("file").alias(file), F.col("row").alias(row)), "gone"))
    return located.join(gone, [file, row], "left_anti").select(*columns_of(docs))


ORACLE = """
WITH t AS (SELECT doc_id, sha256(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')) AS text_sha256 FROM documents),
g AS (SELECT text_sha256, max(doc_id) AS keep_id, count(*) AS group_size FROM t GROUP BY text_sha256)
SELECT doc_id, keep_id, CAST(group_size AS BIGINT) AS group_size, doc_id = keep_id AS kept, text_sha256 FROM t JOIN g USING (text_sha256)
"""
