"""Exact dedup as a stateful stream.

``add`` writes the normalised texts of its rows to a content store in the shared folder, each with its SHA-256 digest, code
points of the original and stable id. A Structured Streaming aggregation reads the small columns of that store and keeps one state row
per digest in RocksDB, with no watermark and hence no expiry: copies seen, the row that stays, and a content
locator (batch, file and row of a text with this digest). Counting is combined before the shuffle, so a digest held by a third of
all rows arrives as one row per task.

A hit is a digest seen before, in this batch or an earlier one. Within the micro-batch that brings a hit the full bytes of its
new texts and of the text its locator names are compared; if they differ, ``DigestCollision`` is raised and the batch is
never used. Texts without a hit are not moved: a bitmap of bounded size tells where hits may lie, and smallest and largest
bytes are combined before the shuffle.

Semantics. Null text counts as empty, so all empty and white-space-only texts are equal. Of equal texts
the one with the most code points stays, then the smallest id (null ids last). A row repeated with the
same id is the same document: it shares the verdict of its id. Empty tables give empty results. Columns
other than id and text are not read. A home takes one ``add`` at a time; one that broke off is begun again.
"""

from __future__ import annotations

import hashlib
import uuid
from collections.abc import Callable
from contextlib import contextmanager

from pyspark.errors import StreamingQueryException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import arrow_map, join_by_key, marks, names_in, require, scratch, touch, with_mark

CONTENT = "doc_id {type}, digest binary, n_points long, plain binary"
STATE_CONF = {
    "spark.sql.streaming.stateStore.providerClass": "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider",
    "spark.sql.streaming.stateStore.rocksdb.boundedMemoryUsage": "true",
    "spark.sql.streaming.stateStore.rocksdb.maxMemoryUsageMB": "64",
    "spark.sql.streaming.stateStore.unloadOnCommit": "true",  # many partitions on one executor hold no memory between batches
    "spark.sql.streaming.stateStore.rocksdb.writeBufferSizeMB": "2",
    "spark.sql.streaming.stateStore.rocksdb.allowFAllocate": "false",  # each store would reserve 4 MB of disk
}
COMPACT_EVERY = 16
_BLANK = b"\x20\x09\x0a\x0b\x0c\x0d"


class DigestCollision(RuntimeError):
    """Two different texts share a digest."""


def normalised(text: str | None) -> bytes:
    return (text or "").encode("utf-8", "surrogatepass").translate(None, _BLANK)


def sha256(plain: bytes) -> bytes:
    return hashlib.sha256(plain).digest()


def content(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", digest: Callable[[bytes], bytes] = sha256) -> DataFrame:
    """doc_id, digest, n_points (code points of the original), plain (normalised bytes) of every row."""

    def work(ids: list, texts: list) -> dict[str, list]:
        plain = [normalised(t) for t in texts]
        return {"doc_id": ids, "digest": [digest(p) for p in plain], "n_points": [len(t or "") for t in texts], "plain": plain}

    return arrow_map(docs, [id_col, text_col], CONTENT.format(type=docs.schema[id_col].dataType.simpleString()), work)


@contextmanager
def _settings(spark: SparkSession, values: dict[str, str]):
    """Runtime settings for the state store, put back afterwards."""
    before = {k: spark.conf.get(k, None) for k in values}
    for k, v in values.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def counted(rows: DataFrame) -> DataFrame:
    """The keyed state: digest, copies, keep (the row that stays), locator."""
    stays = F.struct((-F.col("n_points")).alias("shorter"), F.col("doc_id").isNull().alias("unnamed"), F.col("doc_id").alias("id"))
    return rows.groupBy("digest").agg(F.count(F.lit(1)).alias("copies"), F.min(stays).alias("keep"), F.min("place").alias("locator"))


class StreamingDedup:
    """Folds batches of documents into durable state; a later instance with the same home goes on where this one ended."""

    def __init__(self, spark: SparkSession, home: str | None = None, id_type: str = "bigint", digest: Callable[[bytes], bytes] = sha256) -> None:
        self.spark, self.home, self.digest = spark, home or scratch(spark, "exact-dedup"), digest
        self.schema = CONTENT.format(type=id_type) + ", add int"

    def _numbers(self, folder: str) -> list[int]:
        return sorted(int(x) for x in names_in(self.spark, f"{self.home}/{folder}"))

    def add(self, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> None:
        """Stores the rows' content and runs the stream until it has seen and compared them all."""
        self.resume()
        done = self._numbers("added")
        number = done[-1] + 1 if done else 0
        rows = content(docs, id_col, text_col, self.digest)
        rows.write.mode("overwrite").option("compression", "zstd").parquet(f"{self.home}/content/add={number}")
        touch(self.spark, f"{self.home}/added/{number}")
        self.resume()

    def resume(self) -> None:
        """Processes what the content store holds beyond the checkpoint. A micro-batch replaces its own output, so a replay is
        harmless; batches and adds count as done only after their hits were compared."""
        fresh = sorted(set(self._numbers("added")) - set(self._numbers("compared")))
        if not fresh:
            return
        odd: list[bytes] = []

        def fold(batch: DataFrame, number: int) -> None:
            path = f"{self.home}/updates/{number}"
            batch.write.mode("overwrite").parquet(path)
            odd.extend(self._differing(self.spark.read.schema(batch.schema).parquet(path).where("copies > 1"), fresh))
            if odd:
                raise DigestCollision(odd[0].hex())
            touch(self.spark, f"{self.home}/batches/{number}")

        with _settings(self.spark, STATE_CONF):
            # all new files make one micro-batch: a batch is as large as the frame given to ``add``
            source = self._content(self.spark.readStream)
            query = counted(source.select("doc_id", "digest", "n_points", "place")).writeStream.outputMode("update").option("checkpointLocation", f"{self.home}/state").queryName(f"exact-dedup-{uuid.uuid4().hex[:8]}").trigger(availableNow=True).foreachBatch(fold).start()
            try:
                query.awaitTermination()
            except StreamingQueryException as e:
                if odd:
                    raise DigestCollision(odd[0].hex()) from e
                raise
        for number in fresh:
            touch(self.spark, f"{self.home}/compared/{number}")
        self._compact()

    def _content(self, reader) -> DataFrame:
        place = F.struct("add", F.col("_metadata.file_name").alias("file"), F.col("_metadata.row_index").alias("row"))
        return reader.schema(self.schema).parquet(f"{self.home}/content").withColumn("place", place)

    def _differing(self, hits: DataFrame, fresh: list[int]) -> list[bytes]:
        """One of the hits, if any, whose texts differ: those of the fresh adds, and the older ones that locators name."""
        known = marks(hits, "digest")
        stored = self._content(self.spark.read)
        texts = with_mark(stored.where(F.col("add").isin(fresh)), known, "digest").where("marked").select("digest", "plain")
        named = {r[0] for r in hits.select("locator.add").distinct().collect()} - set(fresh)  # numbers of adds
        if named:
            older = with_mark(stored.where(F.col("add").isin(sorted(named))), known, "digest").where("marked")
            texts = texts.union(older.join(hits.select("digest", F.col("locator").alias("place")), ["digest", "place"]).select("digest", "plain"))
        both = texts.groupBy("digest").agg(F.min("plain").alias("a"), F.max("plain").alias("b"))
        return [bytes(r[0]) for r in both.where("a <> b").select("digest").head(1)]

    def located(self) -> DataFrame:
        """digest and plain: the text that each digest's locator names."""
        return self._content(self.spark.read).join(self.state().select("digest", F.col("locator").alias("place")), ["digest", "place"]).select("digest", "plain")

    def ledger(self) -> DataFrame:
        """doc_id and digest of every row added."""
        return self._content(self.spark.read).select("doc_id", "digest")

    def state(self) -> DataFrame:
        """Newest state per digest. Counts only grow, and the row that stays and the locator only get smaller, so extremes are newest."""
        snapshots, batches = self._numbers("compacted"), self._numbers("batches")
        past = snapshots[-1] if snapshots else -1
        paths = [f"{self.home}/snapshots/{past}"] * (past >= 0) + [f"{self.home}/updates/{n}" for n in batches if n > past]
        kind = self.schema.split(",")[0].removeprefix("doc_id ")
        schema = f"digest binary, copies long, keep struct<shorter:long,unnamed:boolean,id:{kind}>, locator struct<add:int,file:string,row:long>"
        if not paths:
            return self.spark.createDataFrame([], schema)
        found = self.spark.read.schema(schema).parquet(*paths)
        return found if len(paths) == 1 else found.groupBy("digest").agg(F.max("copies").alias("copies"), F.min("keep").alias("keep"), F.min("locator").alias("locator"))

    def _compact(self) -> None:
        """Every ``COMPACT_EVERY`` batches the newest states become one table, so that ``state`` never reads more batches than that."""
        past, batches = self._numbers("compacted"), self._numbers("batches")
        if batches and batches[-1] - (past[-1] if past else -1) >= COMPACT_EVERY:
            self.state().write.mode("overwrite").parquet(f"{self.home}/snapshots/{batches[-1]}")
            touch(self.spark, f"{self.home}/compacted/{batches[-1]}")

    def groups(self) -> DataFrame:
        """digest, group_size, keep_id: one row per distinct text."""
        return self.state().select("digest", F.col("copies").alias("group_size"), F.col("keep.id").alias("keep_id"))

    def classes(self) -> DataFrame:
        """doc_id, digest, group_size, keep_id of every row added."""
        groups = self.groups()
        total = groups.agg(F.sum("group_size")).first()[0] or 0
        return join_by_key(self.ledger(), groups, "digest", "group_size", total)


def dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: doc_id, digest, keep_id, group_size, kept."""
    require(docs, id_col, text_col)
    op = StreamingDedup(docs.sparkSession, id_type=docs.schema[id_col].dataType.simpleString())
    op.add(docs, id_col, text_col)
    return op.classes().select("doc_id", "digest", "keep_id", "group_size", F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"))


def without_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The input rows that stay, all columns."""
    stay = dedup(docs, id_col, text_col).where("kept").select(F.col("doc_id").alias("_stay")).distinct()
    # one plan at every size: the ids that stay grow with the input, so they are never broadcast
    return docs.join(stay.hint("merge"), docs[id_col].eqNullSafe(stay["_stay"]), "left_semi")
