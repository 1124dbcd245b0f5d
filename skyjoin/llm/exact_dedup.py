"""Exact dedup over a persistent digest index, bucketed and sorted by the SHA-256 of the text."""

from __future__ import annotations

import uuid

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import cut, scratch, shared_dir, small_enough, text_of, unused

#: A digest that holds more than this share of all rows is hot; there are at most 1 / HOT_SHARE of those.
HOT_SHARE = 1e-4


def digests(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, digest) of every row; null text counts as empty, no normalisation."""
    return docs.select(F.col(id_col).alias("id"), F.unhex(F.sha2(text_of(text_col), 256)).alias("digest"))


def groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row a digest: the largest id and how many rows hold it.

    Aggregated before the shuffle, so a text that a third of all rows repeat is a row for each task there."""
    return digests(docs, id_col, text_col).groupBy("digest").agg(F.max("id").alias("keep_id"), F.count("*").alias("group_size"))


ROWS = "digest binary, keep_id {id}, n bigint, fresh boolean"


class DigestIndex:
    """A persistent index of digests: an append-only table (digest, keep_id, n, fresh), bucketed and sorted by digest.

    Appending a batch anti-joins its digests with the index by sort-merge, without a shuffle of the index: what is new
    comes in as fresh, what is known as a further row with the batch's largest id and count. groups() sums rows by digest
    inside the buckets, so ids and sizes are always those of all batches. Each append is a new set of sorted files, one a
    bucket; compact() rewrites them as one row a digest.

    The table lives in the shared folder, under a catalog name. The number of buckets, the type of ids and the place of
    the files are written beside it, and a session that opens the same path takes them from there."""

    def __init__(self, spark: SparkSession, name: str | None = None, path: str | None = None, buckets: int | None = None):
        self.spark = spark
        self.name = name or f"digest_index_{uuid.uuid4().hex}"
        self.path = path or (f"{shared_dir(spark)}/{self.name}" if name else scratch(spark, self.name))
        self.buckets = buckets or int(spark.conf.get("spark.sql.shuffle.partitions"))
        self._given = buckets

    def exists(self) -> bool:
        return self.spark.catalog.tableExists(self.name)

    def table(self) -> DataFrame:
        """All rows appended so far."""
        return self.spark.table(self.name)

    def groups(self) -> DataFrame:
        """(digest, keep_id, group_size) over all batches, without a shuffle of the index."""
        return self.table().groupBy("digest").agg(F.max("keep_id").alias("keep_id"), F.sum("n").alias("group_size"))

    def _note(self, id_type: str, location: str) -> None:
        """Appends a line about the files; the one of the highest version counts."""
        version = 1 + max((r["version"] for r in self._notes()), default=0)
        row = self.spark.range(1).select(F.lit(version).alias("version"), F.lit(self.buckets).alias("buckets"), F.lit(id_type).alias("id_type"), F.lit(location).alias("location"))
        row.write.mode("append").json(f"{self.path}.about")

    def _notes(self) -> list:
        try:
            return self.spark.read.schema("version int, buckets int, id_type string, location string").json(f"{self.path}.about").collect()  # a row for each compaction
        except AnalysisException as e:
            if e.getCondition() == "PATH_NOT_FOUND":
                return []
            raise

    def attach(self) -> DigestIndex:
        """Registers the files of an index that an earlier session wrote under this path, with that index's buckets and
        ids. A number of buckets asked for that differs is an error: digests would be looked for in wrong buckets."""
        if self.exists():
            return self
        notes = self._notes()
        if not notes:
            raise ValueError(f"there is no index at {self.path}")
        last = max(notes, key=lambda r: r["version"])
        if self._given and self._given != last["buckets"]:
            raise ValueError(f"the index at {self.path} has {last['buckets']} buckets, not {self._given}")
        self.buckets = last["buckets"]
        self.spark.sql(
            f"CREATE TABLE {self.name} ({ROWS.format(id=last['id_type'])}) USING parquet "
            f"CLUSTERED BY (digest) SORTED BY (digest) INTO {self.buckets} BUCKETS LOCATION '{last['location']}'"
        )
        return self

    def _write(self, rows: DataFrame, mode: str, location: str) -> None:
        (
            rows.select("digest", "keep_id", "n", "fresh")
            .repartition(self.buckets, "digest")
            .write.mode(mode)
            .format("parquet")
            .option("path", location)
            .bucketBy(self.buckets, "digest")
            .sortBy("digest")
            .saveAsTable(self.name)
        )

    def fresh(self, found: DataFrame) -> DataFrame:
        """The digest groups that the index lacks: a sort-merge anti-join on the bucketed table.

        found should come straight from a table, as append() makes it: groups that a shuffle has just dealt to more
        partitions than the index has buckets would have the planner deal the index as well."""
        return found.join(self.table().select("digest").hint("merge"), "digest", "left_anti") if self.exists() else found

    def append(self, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
        """Adds a batch and returns the digest groups that were new with it."""
        found = cut(groups(docs, id_col, text_col).withColumnRenamed("group_size", "n"), "digest-batch")
        if not self.exists():
            self._write(found.withColumn("fresh", F.lit(True)), "overwrite", self.path)
            self._note(found.schema["keep_id"].dataType.simpleString(), self.path)
            return found
        new = cut(self.fresh(found), "digest-new")
        known = found.join(self.table().select("digest").hint("merge"), "digest", "left_semi")
        location = self._location()
        self._write(new.withColumn("fresh", F.lit(True)).unionByName(known.withColumn("fresh", F.lit(False))), "append", location)
        return new

    def _location(self) -> str:
        return max(self._notes(), key=lambda r: r["version"])["location"]

    def compact(self) -> None:
        """Rewrites the index as one sorted file a bucket and one row a digest, at a new place.

        The table is pointed there after the files are whole and noted, so a failure at any point leaves an index that
        can be read. The old files stay for readers that still use them."""
        moved = DigestIndex(self.spark, f"{self.name}_next", f"{self.path}_{uuid.uuid4().hex[:8]}", self.buckets)
        rows = self.groups().select("digest", "keep_id", F.col("group_size").alias("n"), F.lit(True).alias("fresh"))
        moved._write(rows, "overwrite", moved.path)
        self._note(rows.schema["keep_id"].dataType.simpleString(), moved.path)
        self.spark.sql(f"ALTER TABLE {self.name} SET LOCATION '{moved.path}'")
        self.spark.catalog.refreshTable(self.name)
        self.spark.sql(f"DROP TABLE {moved.name}")


def assign(docs: DataFrame, index: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row for each of docs: id, keep_id, group_size, kept, text_sha256 (lowercase hex).

    Digests that hold over HOT_SHARE of all rows, 1 / HOT_SHARE at most, are joined by broadcast; those rows get a
    key of their own in the sort-merge join of the rest, so no key gathers them. Repeated rows (same id and text)
    are all kept or all dropped here; keep() leaves one of them."""
    total = index.agg(F.sum("group_size")).first()[0] or 0
    hot = index.where(F.col("group_size") > F.lit(max(1.0, total * HOT_SHARE))).select(
        "digest", F.col("keep_id").alias("hot_id"), F.col("group_size").alias("hot_size")
    )
    rows = digests(docs, id_col, text_col).join(F.broadcast(hot), "digest", "left")
    rows = rows.withColumn("at", F.when(F.col("hot_size").isNull(), F.col("digest")).otherwise(F.unhex(F.sha2(F.col("id").cast("string"), 224))))
    rest = index.select(F.col("digest").alias("at"), "keep_id", "group_size")
    out = rows.join(rest.hint("merge"), "at", "left")
    size = F.coalesce("hot_size", "group_size")
    keep = F.when(F.col("hot_size").isNull(), F.col("keep_id")).otherwise(F.col("hot_id"))
    return out.select(
        F.col("id").alias(id_col),
        keep.alias("keep_id"),
        size.alias("group_size"),
        F.col("id").eqNullSafe(keep).alias("kept"),
        F.lower(F.hex("digest")).alias("text_sha256"),
    )


#: Batches in which a table goes through an index of its own.
BATCHES = 2


def indexed(docs: DataFrame, index: DigestIndex, id_col: str = "doc_id", text_col: str = "text", batches: int = BATCHES) -> DigestIndex:
    """Puts all rows of docs through the index in batches, by a hash of the id: each after the first passes the anti-join."""
    for i in range(batches):
        index.append(docs.where(F.pmod(F.xxhash64(id_col), F.lit(batches)) == i), id_col, text_col)
    return index


def dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", index: DigestIndex | None = None) -> DataFrame:
    """Exact-copy groups of all rows and whole texts.

    Null and empty texts are equal; of equal texts the largest id stays. With an index, its texts belong to the groups
    as well: keep_id and group_size are those of all batches so far. An empty table gives an empty result; other columns
    are not read, so their names cannot clash."""
    if index is None:
        index = indexed(docs, DigestIndex(docs.sparkSession), id_col, text_col)
    else:
        index.append(docs, id_col, text_col)
    return assign(docs, cut(index.groups(), "digest-groups"), id_col, text_col)


def keep(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", index: DigestIndex | None = None) -> DataFrame:
    """docs, all columns, without the rows that exact dedup drops; of repeated rows one stays.

    Without an index, of equal texts the largest id stays. With one, rows whose text it knows all go, and of new texts
    the largest id stays. Null and empty texts are equal. Texts are shuffled only if the dropped ids exceed
    BROADCAST_ROWS, or for ids that repeat. Columns of docs may have any name."""
    if index is None:
        known = cut(indexed(docs, DigestIndex(docs.sparkSession), id_col, text_col).groups(), "digest-groups")
    else:
        known = index.append(docs, id_col, text_col).withColumnRenamed("n", "group_size")
    name = unused(docs, "id", "sha")
    rows = assign(docs, known, id_col, text_col)
    stay = rows.select(F.col(id_col).alias(name["id"]), F.unhex("text_sha256").alias(name["sha"]), (F.col("kept") & F.col("group_size").isNotNull()).alias("kept"))
    own = unused(docs, "k", "d")
    out = docs.withColumns({own["k"]: F.col(id_col), own["d"]: F.unhex(F.sha2(text_of(text_col), 256))})
    # rows are told apart by id and digest: an id may repeat with another text
    same = F.col(own["k"]).eqNullSafe(F.col(name["id"])) & (F.col(own["d"]) == F.col(name["sha"]))
    drop = stay.where("not kept").drop("kept").distinct()
    if small_enough(drop):
        out = out.join(F.broadcast(drop), same, "left_anti")
    else:
        out = out.join(stay.where("kept").drop("kept").hint("merge"), same, "left_semi")
    again = stay.where("kept").groupBy(name["id"], name["sha"]).count().where("count > 1").drop("count")
    if not again.isEmpty():
        again = F.broadcast(again) if small_enough(again) else again
        once = out.join(again, same, "left_semi").dropDuplicates([own["k"], own["d"]])
        out = out.join(again, same, "left_anti").unionByName(once)
    return out.select(*(F.col(f"`{c}`") for c in docs.columns))
