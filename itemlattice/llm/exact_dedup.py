"""Exact deduplication against a persistent digest index.

The index is a table of one row per distinct text, bucketed and sorted by the SHA-256 of the text without white
space.  A batch is reduced to digests (texts never move), its distinct digests are anti-joined with the index bucket
by bucket, and what is new is appended with the document that represents it.

A batch has a name that the index keeps with each digest.  Rows that a batch has appended itself aren't held against
it, so a batch that is taken again after a failure gets the answer it would have got, and appends only what is missing.
Buckets are sized by rows: an index that has outgrown them, or has gathered many files in each, is rewritten with one
sorted file a bucket, as a new version that a small file in its folder names.

Defined results.  Null text counts as empty; all empty texts are one group.  Of equal texts the row with the most code
points stays, then the smallest doc_id (a null doc_id after all others), then the smallest hash of the text.  Of rows
that repeat doc_id and text only one stays.  An empty table gives an empty result.  Extra columns are kept or ignored,
whatever their names: only ``doc_id`` and ``text`` are read.
"""

from __future__ import annotations

import json
import math
import uuid

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from itemlattice.llm.common import SPACES, documents, first_rows, scratch, shuffles_removed, text_or_empty, work_path, written
from itemlattice.plans.storage import registered

#: Rows of a bucket that a new index is laid out for, and by how many times and files a bucket may grow before a rewrite.
BUCKET_ROWS, LEAST_BUCKETS, GROWTH, FILES = 1_000_000, 8, 4, 16


def normalised(text: Column) -> Column:
    return F.translate(F.coalesce(text, F.lit("")), SPACES, "")


def digests(docs: DataFrame) -> DataFrame:
    """doc_id, text_hash (tells rows of one doc_id apart), digest (32 bytes), n_chars of the original text; nothing else leaves the scan."""
    text = text_or_empty()
    return docs.select(F.col("doc_id").cast("long"), F.xxhash64("text").alias("text_hash"), F.unhex(F.sha2(normalised(text), 256)).alias("digest"), F.char_length(text).cast("long").alias("n_chars"))


def groups(found: DataFrame) -> DataFrame:
    """One row per digest: the document that stays (``keep_rows`` identical rows) and the size of the group.

    Equal rows are counted first, and map tasks pre-aggregate, so a text with a third of all rows sends one row per task.
    """
    rows = found.groupBy("digest", "doc_id", "text_hash", "n_chars").agg(F.count(F.lit(1)).alias("rows"))
    order = F.struct((-F.col("n_chars")).alias("longest"), F.col("doc_id").isNull().alias("unnamed"), F.col("doc_id"), F.col("text_hash"), F.col("rows"))
    best = rows.groupBy("digest").agg(F.min(order).alias("first"), F.sum("rows").alias("group_size"))
    return best.select("digest", F.col("first.doc_id").alias("keep_id"), F.col("first.text_hash").alias("keep_hash"), F.col("first.rows").alias("keep_rows"), (-F.col("first.longest")).alias("keep_chars"), "group_size")


class DigestIndex:
    """Bucketed, sorted table of the digests seen so far: digest, keep_id, keep_chars, batch.

    ``path`` lies in the shared folder unless given; an index that an earlier session has written there is taken up.
    """

    def __init__(self, spark: SparkSession, path: str | None = None, bucket_rows: int = BUCKET_ROWS):
        self.spark, self.bucket_rows = spark, bucket_rows
        self.path = path or work_path(spark, "digest-index")
        at = self._at("")
        self.fs = at.getFileSystem(spark._jsc.hadoopConfiguration())
        self.path = self.fs.makeQualified(at).toString()  # as the file system spells it
        self.version, self.buckets, self.table = 0, 0, None
        if self.fs.exists(self._at("index.json")):
            stream = self.fs.open(self._at("index.json"))
            meta = json.loads(spark._jvm.org.apache.commons.io.IOUtils.toString(stream, "UTF-8"))
            stream.close()
            self._attach(meta["version"], meta["buckets"])

    def _at(self, name: str):
        return self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.path}/{name}" if name else self.path)

    def _attach(self, version: int, buckets: int) -> None:
        """Names the files of a version in the catalog; a table that isn't there any more needs no repair."""
        self.version, self.buckets, self.table = version, buckets, f"digest_index_{uuid.uuid4().hex}"
        self.spark.sql(f"CREATE TABLE {self.table} (digest BINARY, keep_id BIGINT, keep_chars BIGINT, batch STRING) USING parquet CLUSTERED BY (digest) SORTED BY (digest) INTO {buckets} BUCKETS LOCATION '{self.path}/v{version}'")
        registered(self.spark, self.table)

    def _commit(self) -> None:
        new = self._at(f".{uuid.uuid4().hex}.new")
        out = self.fs.create(new)
        out.write(bytearray(json.dumps({"version": self.version, "buckets": self.buckets}).encode()))
        out.close()
        jvm = self.spark._jvm
        over = self.spark.sparkContext._gateway.new_array(getattr(jvm.org.apache.hadoop.fs, "Options$Rename"), 1)
        over[0] = getattr(jvm.org.apache.hadoop.fs, "Options$Rename").OVERWRITE
        jvm.org.apache.hadoop.fs.FileContext.getFileContext(self.fs.getUri(), self.spark._jsc.hadoopConfiguration()).rename(new, self._at("index.json"), over)

    def close(self) -> None:
        """Takes the table out of the catalog; the files stay."""
        if self.table:
            self.spark.sql(f"DROP TABLE IF EXISTS {self.table}")

    def read(self) -> DataFrame:
        return self.spark.table(self.table) if self.table else self.spark.createDataFrame([], "digest binary, keep_id long, keep_chars long, batch string")

    def _files(self) -> int:
        at = self._at(f"v{self.version}")
        return sum(1 for s in self.fs.listStatus(at) if s.getPath().getName().endswith(".parquet")) if self.fs.exists(at) else 0

    def _append(self, rows: DataFrame) -> None:
        """One task per bucket: each bucket of the append is one sorted file."""
        with shuffles_removed(self.spark):
            (rows.select("digest", "keep_id", "keep_chars", "batch").repartition(self.buckets, "digest")
             .write.format("parquet").mode("append").bucketBy(self.buckets, "digest").sortBy("digest").option("path", f"{self.path}/v{self.version}").saveAsTable(self.table))

    def make_room(self, rows: int) -> None:
        """Lays out the index for ``rows`` more digests, anew if its buckets have become too large or have many files."""
        held = self.read().count() if self.table else 0
        wanted = max(LEAST_BUCKETS, 1 << max(0, math.ceil(math.log2(max(1, (held + rows) / self.bucket_rows)))))
        if self.table and wanted <= GROWTH * self.buckets and self._files() <= FILES * self.buckets:
            return
        before, old = self.read(), self._at(f"v{self.version}")
        gone = self.table
        self._attach(self.version + 1, max(wanted, self.buckets))
        if held:
            self._append(before)
        self._commit()
        if gone:
            self.spark.sql(f"DROP TABLE IF EXISTS {gone}")
            self.fs.delete(old, True)

    def decide(self, found: DataFrame, batch: str | None = None) -> DataFrame:
        """Appends the digests of ``found`` (see ``digests``) that the index lacks; returns one row per digest, written.

        Columns: digest, keep_id, keep_hash, keep_rows, group_size (rows of this batch), fresh.  ``fresh`` is false for
        every text that an earlier batch has brought; ``keep_id`` then names the document in the index.
        """
        batch = batch or uuid.uuid4().hex
        with scratch(self.spark):
            own = written(groups(found), "digest-groups")
            self.make_room(own.count())
            known = self.read().filter(F.col("batch") != batch).select("digest", F.col("keep_id").alias("known_id"))
            fresh = own.hint("merge").join(known, "digest", "left_anti").withColumn("fresh", F.lit(True))
            old = own.hint("merge").join(known, "digest").withColumn("keep_id", F.col("known_id")).withColumn("fresh", F.lit(False)).drop("known_id")
            state = written(fresh.unionByName(old), "digest-state", keep=True)
            new = state.filter("fresh").withColumn("batch", F.lit(batch))
            again = self.read().filter(F.col("batch") == batch)
            self._append(new.join(again, "digest", "left_anti") if again.limit(1).count() else new)
        return state

    def ingest(self, found: DataFrame, batch: str | None = None) -> DataFrame:
        """One row per row of ``found``: doc_id, digest, n_chars, keep_id, group_size, kept.  ``found`` is read twice: a stored table."""
        state = self.decide(found, batch)
        # numbered by the whole row, so a group of copies spreads over the tasks
        copies = found.withColumn("copy", F.row_number().over(Window.partitionBy("digest", "doc_id", "text_hash").orderBy("n_chars")))
        kept = F.col("fresh") & F.col("doc_id").eqNullSafe(F.col("keep_id")) & (F.col("text_hash") == F.col("keep_hash")) & (F.col("copy") == 1)
        return copies.join(state, "digest").select("doc_id", "digest", "n_chars", "keep_id", "group_size", kept.alias("kept"))


def dedup(docs: DataFrame, index: DigestIndex | None = None, batch: str | None = None) -> DataFrame:
    """One row per document of ``docs``, deduplicated against ``index`` (a new one if none is given)."""
    return (index or DigestIndex(docs.sparkSession)).ingest(written(digests(docs), "digests"), batch)


def keep_first(docs: DataFrame, index: DigestIndex | None = None, batch: str | None = None) -> DataFrame:
    """The rows of ``docs`` that stay, with all their columns.  Decided on digests; the texts move once, in no order."""
    state = (index or DigestIndex(docs.sparkSession)).decide(written(digests(docs), "digests"), batch)
    return first_rows(docs, state.filter("fresh").select(F.col("keep_id").alias("doc_id"), F.col("keep_hash").alias("text_hash"), F.col("keep_rows").alias("rows")))


def in_arrivals(docs: DataFrame, index: DigestIndex | None = None) -> DataFrame:
    """Like ``dedup``, with ``docs`` taken as two arrivals, the longer texts first: the second meets an index that isn't empty.

    No text of the second is longer than its equals in the first, so the index names the document that stays.
    """
    index, found = index or DigestIndex(docs.sparkSession), written(digests(docs), "digests")
    middle = (found.approxQuantile("n_chars", [0.5], 0.05) or [0.0])[0]
    arrivals = found.filter(F.col("n_chars") >= middle), found.filter(F.col("n_chars") < middle)
    both = index.ingest(arrivals[0]).unionByName(index.ingest(arrivals[1]))
    sizes = found.groupBy("digest").agg(F.count(F.lit(1)).alias("group_size"))
    return both.drop("group_size").join(sizes, "digest")


def op2_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return in_arrivals(documents(spark, sf_dir)).select("doc_id", "keep_id", "group_size", "kept", F.lower(F.hex("digest")).alias("text_sha256"))


SQL = r"""
WITH d AS (SELECT doc_id, length(coalesce(text, '')) AS n, sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]', '', 'g')) AS text_sha256 FROM documents),
     w AS (SELECT *, first_value(doc_id) OVER (PARTITION BY text_sha256 ORDER BY n DESC, doc_id) AS keep_id, count(*) OVER (PARTITION BY text_sha256) AS group_size FROM d)
SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, text_sha256 FROM w
"""

QUERIES = {"op2_exact_dedup": op2_exact_dedup}
ORACLES = {"op2_exact_dedup": SQL}
