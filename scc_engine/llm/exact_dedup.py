"""Exact duplicates by a persistent digest index: a table bucketed and sorted by digest, to which
each batch of new documents is compared by a sort-merge anti-join and whose new digests are appended."""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from scc_engine.llm.common import BLANK, scratch_path, stage, text_of


def digest(text: Column) -> Column:
    """SHA-256 of the text without its white space, in lower-case hex."""
    return F.sha2(F.regexp_replace(text, BLANK + "+", ""), 256)


class DigestIndex:
    """Digests of all documents seen, with the document that stays for each.

    Opening an existing `path` continues it, in this session or a later one. A batch that is added again
    (say, after a failure) gets the same verdicts, as a digest is appended once.

    Edge cases: a null text counts as empty; all empty texts are one group; a null doc_id loses ties to any
    other; rows with one doc_id and texts of one length and digest are one document, so both are kept;
    an empty batch gives no rows; further columns of the batch are ignored.

    buckets: by default as many as spark.sql.shuffle.partitions. It is recorded beside the digests, and an index that is continued keeps
    its own; rebuilt() gives one with more, for when buckets have grown too large for a task.
    """

    def __init__(self, spark: SparkSession, path: str | None = None, buckets: int | None = None):
        self.spark, self.path = spark, path or scratch_path(spark, "digests")
        self.buckets = self._recorded(buckets or int(spark.conf.get("spark.sql.shuffle.partitions")))
        self.table = f"digest_index_{uuid.uuid4().hex}"
        spark.sql(
            f"CREATE TABLE {self.table} (digest STRING, keep_id BIGINT, keep_chars BIGINT, group_size BIGINT) USING parquet "
            f"CLUSTERED BY (digest) SORTED BY (digest) INTO {int(self.buckets)} BUCKETS LOCATION '{self.path}'"
        )

    def _recorded(self, buckets: int) -> int:
        """The number in the name of a marker file, which is made with this one where there is none."""
        jvm, conf = self.spark.sparkContext._jvm, self.spark.sparkContext._jsc.hadoopConfiguration()
        files = jvm.org.apache.hadoop.fs.Path(self.path).getFileSystem(conf)
        found = files.globStatus(jvm.org.apache.hadoop.fs.Path(f"{self.path}/_buckets-*"))
        if found:
            return int(found[0].getPath().getName().split("-")[1])
        files.create(jvm.org.apache.hadoop.fs.Path(f"{self.path}/_buckets-{buckets}")).close()
        return buckets

    def rebuilt(self, buckets: int, path: str | None = None) -> DigestIndex:
        """The same digests in another number of buckets, in a folder of their own."""
        new = DigestIndex(self.spark, path, buckets)
        self.rows().repartition(buckets, "digest").write.insertInto(new.table)
        self.spark.catalog.refreshTable(new.table)
        return new

    def rows(self) -> DataFrame:
        return self.spark.table(self.table)

    def add(self, docs: DataFrame) -> DataFrame:
        """Appends the digests that are new, and returns for each row of the batch
        doc_id, keep_id, group_size, kept and text_sha256. Of equal texts the one with most code points stays,
        then the smallest doc_id; a digest that the index already had keeps its earlier document, and
        group_size then adds this batch's rows to those that were there when it was appended."""
        prints = stage(docs.select("doc_id", digest(text_of()).alias("digest"), F.char_length(text_of()).cast("long").alias("chars")), "prints")
        best = F.min(F.struct((-F.col("chars")).alias("less"), F.col("doc_id").isNull().alias("unnamed"), F.col("doc_id")))
        groups = prints.groupBy("digest").agg(best.alias("best"), F.count(F.lit(1)).alias("group_size"))
        fresh = groups.select("digest", F.col("best.doc_id").alias("keep_id"), (-F.col("best.less")).alias("keep_chars"), "group_size")
        known = self.rows()
        earlier = stage(fresh.alias("n").join(known.hint("merge").alias("k"), "digest", "left_semi").select("digest", F.col("group_size").alias("more")), "again")
        fresh.join(known.select("digest").hint("merge"), "digest", "left_anti").repartition(self.buckets, "digest").write.insertInto(self.table)
        self.spark.catalog.refreshTable(self.table)
        counts = self.rows().join(earlier, "digest", "left").withColumn("group_size", F.col("group_size") + F.coalesce("more", F.lit(0))).drop("more")
        return (
            prints.join(counts, "digest")
            .withColumn("kept", F.col("doc_id").eqNullSafe(F.col("keep_id")) & (F.col("chars") == F.col("keep_chars")))
            .select("doc_id", "keep_id", "group_size", "kept", F.col("digest").alias("text_sha256"))
        )


def exact_dedup(docs: DataFrame, index: DigestIndex | None = None) -> DataFrame:
    """Verdicts on each document against the index, by default a new one."""
    return (index or DigestIndex(docs.sparkSession)).add(docs)
