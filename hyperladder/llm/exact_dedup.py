"""Exact dedup against a persistent digest index.

The index is a table bucketed and sorted by SHA-256 digest, kept in a folder that any later session can open by its path. A batch
is reduced to one row per digest (partial aggregation, so that a text that fills a third of the batch is one row per task
before the shuffle), anti-joined with the index by sort-merge, and what is new is appended in the same buckets. The verdict
for each document is then a join of its digest with the index. Digests that hold more than a thousandth of the batch, new
or known, are at most a thousand; these alone are broadcast, and the rest join by sort-merge without a hot key.

The number of buckets is fixed when an index is made; ``rebucketed`` writes a larger one when it has outgrown them.

Edge cases: a null text counts as empty; a null id can win only if its whole group has none; repeated rows count each;
an empty batch gives an empty result and leaves the index as it was; other columns are not looked at; texts of any length
are digested whole.
"""

from __future__ import annotations

import hashlib
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hyperladder.llm.common import HOT_SHARE, delete, fresh, scratch, settle, text_or_empty

SCHEMA = "digest binary, keep_id long, group_size long, batch string"


class DigestIndex:
    """A bucketed table (digest, keep_id, group_size, batch) at ``path``; what is there already is opened with its own buckets.

    ``group_size`` counts the rows of the batch that brought the digest. Without a path the index goes to the scratch folder.
    """

    def __init__(self, spark: SparkSession, path: str | None = None, buckets: int | None = None):
        self.spark, self.path = spark, (path or scratch(spark, "digest-index")).rstrip("/")
        self.table = "digest_index_" + hashlib.sha256(self.path.encode()).hexdigest()[:24]
        made = self._buckets_there()
        if made and buckets and made != buckets:
            raise ValueError(f"the index at {self.path} has {made} buckets")
        self.buckets = made or buckets or max(8, int(spark.conf.get("spark.sql.shuffle.partitions")))
        if not made:
            spark.createDataFrame([(self.buckets,)], "buckets int").coalesce(1).write.parquet(f"{self.path}/about")
        if not spark.catalog.tableExists(self.table):
            spark.sql(f"CREATE TABLE {self.table} ({SCHEMA}) USING parquet CLUSTERED BY (digest) SORTED BY (digest) INTO {self.buckets} BUCKETS LOCATION '{self.path}/digests'")

    def _buckets_there(self) -> int | None:
        place = self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.path}/about/_SUCCESS")
        if not place.getFileSystem(self.spark._jsc.hadoopConfiguration()).exists(place):
            return None
        return self.spark.read.schema("buckets int").parquet(f"{self.path}/about").first()[0]

    def _append(self, rows: DataFrame) -> None:
        rows = rows.repartition(self.buckets, "digest").sortWithinPartitions("digest").select("digest", "keep_id", "group_size", "batch")
        rows.write.mode("append").format("parquet").bucketBy(self.buckets, "digest").sortBy("digest").saveAsTable(self.table)

    def rows(self) -> DataFrame:
        return self.spark.table(self.table)

    def drop(self) -> None:
        """The table and its folder."""
        self.spark.sql(f"DROP TABLE IF EXISTS {self.table}")
        delete(self.spark, self.path)

    def add(self, digests: DataFrame, batch: str) -> DataFrame:
        """Append the digests that the index lacks; of a batch's equal digests the largest id stays. A batch that is sent again
        adds nothing. Returns the batch's own groups (digest, keep_id, group_size)."""
        groups = digests.groupBy("digest").agg(F.max("doc_id").alias("keep_id"), F.count(F.lit(1)).alias("group_size"))
        known = self.rows().select("digest").hint("merge")
        groups = settle(groups, "groups")  # else the anti-join would move below the aggregation and meet hot digests row by row
        self._append(groups.join(known, "digest", "left_anti").withColumn("batch", F.lit(batch)))
        return groups

    def rebucketed(self, path: str, buckets: int) -> DigestIndex:
        """A copy at another path with other buckets."""
        out = DigestIndex(self.spark, path, buckets)
        out._append(self.rows())
        return out


def digests_of(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.unhex(F.sha2(text_or_empty(text_col).cast("binary"), 256)).alias("digest"))


def judged(digests: DataFrame, index: DigestIndex, groups: DataFrame, batch: str) -> DataFrame:
    """Each row of a batch that the index has taken in: doc_id, digest, keep_id, kept. ``groups`` are the batch's own."""
    verdicts = index.rows().select("digest", "keep_id", (F.col("batch") == batch).alias("new"))
    least = F.lit(max(1.0, HOT_SHARE * digests.count()))
    hot = F.broadcast(groups.where(F.col("group_size") > least).select("digest"))  # at most 1 / HOT_SHARE rows, known or new
    in_hot = digests.join(F.broadcast(verdicts.join(hot, "digest")), "digest")
    rest = digests.join(hot, "digest", "left_anti").join(verdicts.hint("merge"), "digest")
    return in_hot.unionByName(rest).select("doc_id", "digest", "keep_id", (F.col("new") & F.col("doc_id").eqNullSafe(F.col("keep_id"))).alias("kept"))


def sized(verdicts: DataFrame, groups: DataFrame) -> DataFrame:
    """Adds ``group_size`` from groups (digest, group_size), hot digests by broadcast."""
    least = F.lit(max(1.0, HOT_SHARE * verdicts.count()))
    hot, cold = groups.where(F.col("group_size") > least), groups.where(F.col("group_size") <= least)
    rest = verdicts.join(F.broadcast(hot.select("digest")), "digest", "left_anti").join(cold.hint("merge"), "digest")
    out = verdicts.join(F.broadcast(hot), "digest").unionByName(rest)
    return out.select("doc_id", "keep_id", "group_size", "kept", F.lower(F.hex("digest")).alias("text_sha256"))


def dedup(docs: DataFrame, index: DigestIndex | None = None, id_col: str = "doc_id", text_col: str = "text", batch: str | None = None) -> DataFrame:
    """One row per document: doc_id, keep_id, group_size (equal texts of this batch), kept, text_sha256.

    ``kept`` is true for the document whose id the index holds for its digest; with an index filled by earlier batches,
    documents whose digest it knows are all dropped in favour of the earlier id.
    """
    index = index or DigestIndex(docs.sparkSession)
    batch = batch or uuid.uuid4().hex
    digests = settle(digests_of(docs, id_col, text_col), "digests")
    groups = index.add(digests, batch)
    return sized(judged(digests, index, groups, batch), groups.select("digest", "group_size"))


def dedup_in_batches(docs: DataFrame, batches: int = 2, index: DigestIndex | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The same over a table that arrives in ``batches`` ranges of ids, the largest first: of equal texts, whatever batch they
    come in, the largest id stays. ``group_size`` counts over all batches. Null ids come last."""
    index = index or DigestIndex(docs.sparkSession)
    digests = settle(digests_of(docs, id_col, text_col), "digests")
    cuts = digests.agg(F.percentile_approx("doc_id", [i / batches for i in range(batches - 1, 0, -1)])).first()[0] if batches > 1 else []
    number = F.lit(0)
    for cut in cuts or []:
        number = number + F.when(F.col("doc_id") >= cut, 0).otherwise(1)
    run, out, groups = uuid.uuid4().hex, None, None
    for i in range(len(cuts or []) + 1):
        part = digests.where(number == i)
        own = index.add(part, f"{run}-{i}")
        verdicts = settle(judged(part, index, own, f"{run}-{i}"), "verdicts")
        out, groups = (verdicts, own) if out is None else (out.unionByName(verdicts), groups.unionByName(own))
    sizes = settle(groups.groupBy("digest").agg(F.sum("group_size").alias("group_size")), "sizes")
    return sized(out, sizes)


def keep_unique(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` that stay, with their own columns; of repeated rows (same id, same text) one stays.

    The join is on id and digest together, so that a hot text does not meet in one task.
    """
    key, sha = fresh(docs.columns, "_keep_id"), fresh(docs.columns, "_keep_sha")
    index = DigestIndex(docs.sparkSession)
    winners = settle(dedup(docs, index, id_col, text_col).where("kept").groupBy("doc_id", "text_sha256").count(), "winners")
    index.drop()
    ids = winners.select(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).alias(key), F.col("text_sha256").alias(sha))
    tagged = docs.withColumn(key, F.coalesce(F.col(id_col).cast("long").cast("string"), F.lit(""))).withColumn(sha, F.sha2(text_or_empty(text_col).cast("binary"), 256))
    kept = tagged.join(ids, [key, sha], "left_semi")
    if not winners.where("count > 1").isEmpty():
        kept = kept.dropDuplicates([key, sha])
    return kept.select(*[F.col(f"`{c}`") for c in docs.columns])
