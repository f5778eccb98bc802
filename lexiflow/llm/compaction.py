"""Shard store with size-tiered compaction and versioned manifests.

Arrivals are appended as small immutable Parquet files. Compaction sorts the files
into tiers by size (each tier ``ratio`` times the one below), joins files of one
tier into groups of about the target size and rewrites each group as one file. A
manifest lists the files of a version. It is written aside under a name of its own; a
version is published by one small file that names it and that can be put in place only
where none stands yet, whole or not at all. So readers see the old version or the new one
and of several writers of a version one succeeds and the others fail.

``vacuum`` removes what no kept version names, but only files older than ``retain``
seconds: files of an append that is still to be committed, and versions that a reader may
have listed, are left.

Rows, nulls and repeated rows are kept as they come; an empty table appends no
file. Columns may have any name. All row work is DataFrame operations; the driver
handles manifests only.
"""

from __future__ import annotations

import time
import uuid

from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from lexiflow.llm.common import shared_dir

MANIFEST = "path string, bytes bigint, rows bigint, added bigint"
FEW = 10_000


class ShardStore:
    def __init__(self, spark: SparkSession, root: str, schema):
        self.spark, self.root, self.schema = spark, root.rstrip("/"), schema
        jvm = spark._jvm
        self._path = jvm.org.apache.hadoop.fs.Path
        self._fs = self._path(self.root).getFileSystem(spark._jsc.hadoopConfiguration())

    # --- manifests -----------------------------------------------------------
    def _pointer(self, version: int) -> str:
        return f"{self.root}/versions/v{version:010d}"

    def versions(self) -> list[int]:
        top = self._path(f"{self.root}/versions")
        if not self._fs.exists(top):
            return []
        return sorted(int(s.getPath().getName()[1:]) for s in self._fs.listStatus(top) if s.getPath().getName().startswith("v"))

    def version(self) -> int:
        return (self.versions() or [0])[-1]

    def _named(self, version: int) -> str:
        """The manifest that a version's file names."""
        stream = self._fs.open(self._path(self._pointer(version)))
        try:
            return str(self.spark._jvm.org.apache.commons.io.IOUtils.toString(stream, "UTF-8")).strip()
        finally:
            stream.close()

    def manifest(self, version: int | None = None) -> DataFrame:
        version = self.version() if version is None else version
        if version == 0:
            return self.spark.createDataFrame([], MANIFEST)
        return self.spark.read.schema(MANIFEST).parquet(f"{self.root}/manifest/{self._named(version)}")

    def commit(self, files: DataFrame, base: int) -> int:
        """Publishes ``files`` as version ``base + 1``; fails if another writer was first."""
        name = uuid.uuid4().hex
        files.select("path", "bytes", "rows", "added").coalesce(1).write.parquet(f"{self.root}/manifest/{name}")
        if not self._publish(name, base + 1):
            self._fs.delete(self._path(f"{self.root}/manifest/{name}"), True)
            raise RuntimeError(f"version {base + 1} was committed by another writer")
        return base + 1

    def _publish(self, name: str, version: int) -> bool:
        """Puts a version's file in place unless one stands there; whether it is ours that stands there now."""
        jvm, place, aside = self.spark._jvm, self._path(self._pointer(version)), self._path(f"{self.root}/aside/{name}")
        self._fs.mkdirs(place.getParent())
        stream = self._fs.create(aside, False)
        stream.write(bytearray(name.encode()))
        stream.close()
        try:
            if place.toUri().getScheme() in (None, "file") and self._fs.getScheme() == "file":
                # a plain file system renames over what is there; a hard link never does
                link = jvm.java.nio.file.Paths.get
                none = self.spark.sparkContext._gateway.new_array(jvm.java.lang.String, 0)
                jvm.java.nio.file.Files.createLink(link(place.toUri().getPath(), none), link(aside.toUri().getPath(), none))
            else:
                options = self.spark.sparkContext._gateway.new_array(getattr(jvm.org.apache.hadoop.fs, "Options$Rename"), 0)
                context = jvm.org.apache.hadoop.fs.FileContext.getFileContext(place.toUri(), self.spark._jsc.hadoopConfiguration())
                context.rename(aside, place, options)  # fails where the target stands
        except Py4JJavaError as failed:
            kind = failed.java_exception.getClass().getName()
            if "FileAlreadyExists" not in kind:
                raise
            return False
        finally:
            if self._fs.exists(aside):
                self._fs.delete(aside, False)
        return self._named(version) == name

    # --- writing -------------------------------------------------------------
    def _write(self, df: DataFrame, runs: str) -> str:
        where = f"{self.root}/data/{uuid.uuid4().hex}"
        df.write.partitionBy(runs).parquet(where)
        return where

    def _files(self, where: str, added: int) -> DataFrame:
        held = self.spark.read.schema(self.schema).option("recursiveFileLookup", "true").parquet(where)
        meta = held.select(F.col("_metadata.file_path").alias("path"), F.col("_metadata.file_size").alias("bytes"))
        return meta.groupBy("path", "bytes").agg(F.count("*").alias("rows")).withColumn("added", F.lit(added).cast("long"))

    def append(self, df: DataFrame, arrival=None) -> int:
        """Adds ``df`` as small files, those of one ``arrival`` value apart from the others'."""
        base = self.version()
        run = "__run" + "_" * max(map(len, df.columns))  # longer than any column's name
        where = self._write(df.withColumn(run, arrival if arrival is not None else F.lit(0)), run)
        return self.commit(self.manifest(base).unionByName(self._files(where, base + 1)), base)

    def plan(self, target: int, ratio: float = 4.0, least: int = 1 << 14) -> DataFrame:
        """(path, grp): which files to rewrite together. Files of two thirds of the target or more stay."""
        small = self.manifest().filter(F.col("bytes") < target * 2 // 3)
        tier = F.floor(F.log(F.greatest(F.col("bytes"), F.lit(least)) / F.lit(float(least))) / F.log(F.lit(ratio))).cast("int")
        sized = small.select("path", "bytes", tier.alias("tier"))
        run = F.sum("bytes").over(W.partitionBy("tier").orderBy("bytes", "path").rowsBetween(W.unboundedPreceding, 0))
        grouped = sized.withColumn("grp", F.concat_ws("-", "tier", F.floor((run - 1) / F.lit(target))))
        return grouped.withColumn("n", F.count("*").over(W.partitionBy("grp"))).filter("n > 1").select("path", "grp")

    def compact(self, target: int, ratio: float = 4.0, rounds: int = 3, at_once: int = 200) -> int:
        """Rewrites groups of similarly sized files until no tier has a group; the version reached.

        A group's files are read by one task and written as one file: no shuffle, no
        sort. ``at_once`` groups make a job and a version. After the first round what
        is left over in several tiers is joined whatever its tier.
        """
        reader = self.spark.read.schema(self.schema)
        for turn in range(rounds):
            groups: dict[str, list[str]] = {}
            for r in self.plan(target, ratio if turn == 0 else 1e9).collect():  # file names only
                groups.setdefault(r.grp, []).append(r.path)
            if not groups:
                break
            todo = list(groups.values())
            for k in range(0, len(todo), at_once):
                part, base, merged = todo[k : k + at_once], self.version(), None
                for paths in part:
                    one = reader.parquet(*paths).coalesce(1)
                    merged = one if merged is None else merged.union(one)
                where = f"{self.root}/data/{uuid.uuid4().hex}"
                merged.write.parquet(where)
                gone = self.spark.createDataFrame([(p,) for paths in part for p in paths], "path string")
                self.commit(self.manifest(base).join(gone, "path", "left_anti").unionByName(self._files(where, base + 1)), base)
        return self.version()

    def vacuum(self, retain: float = 7 * 86_400, keep: int = 1) -> int:
        """Removes versions but the last ``keep``, and data files and manifests that no version left names, if they are
        older than ``retain`` seconds; the number of files removed.

        ``retain`` must be longer than any append or compaction takes from its first file to its
        commit, and than readers hold on to a version.
        """
        limit = (time.time() - retain) * 1000
        old = lambda path: self._fs.getFileStatus(self._path(path)).getModificationTime() < limit
        for v in self.versions()[:-keep]:
            if old(self._pointer(v)):
                self._fs.delete(self._path(self._pointer(v)), False)
        left = self.versions()
        plain = lambda p: self._path(p).toUri().getPath()
        live, named = set(), {self._named(v) for v in left}
        for v in left:
            live.update(plain(r.path) for r in self.manifest(v).select("path").toLocalIterator())
        dead = []
        if self._fs.exists(self._path(f"{self.root}/data")):
            listing = self._fs.listFiles(self._path(f"{self.root}/data"), True)
            while listing.hasNext():
                found = listing.next()
                path = found.getPath()
                if path.getName().endswith(".parquet") and path.toUri().getPath() not in live and found.getModificationTime() < limit:
                    dead.append(path)
        for path in dead:
            self._fs.delete(path, False)
        if self._fs.exists(self._path(f"{self.root}/manifest")):
            for s in self._fs.listStatus(self._path(f"{self.root}/manifest")):
                if s.getPath().getName() not in named and s.getModificationTime() < limit:
                    self._fs.delete(s.getPath(), True)
        return len(dead)

    # --- reading -------------------------------------------------------------
    def read(self, version: int | None = None) -> DataFrame:
        """Rows of a version. Up to ``FEW`` files are named; beyond that the folder is read and other files are joined away."""
        files = self.manifest(version).select("path")
        some = files.limit(FEW + 1).collect()
        reader = self.spark.read.schema(self.schema)
        if not some:
            return self.spark.createDataFrame([], self.schema)
        if len(some) <= FEW:
            return reader.parquet(*[r.path for r in some])
        held = reader.option("recursiveFileLookup", "true").parquet(f"{self.root}/data")
        names = [f.name for f in self.schema]
        mark = "__path" + "_" * max(map(len, names))
        marked = held.select(*names, F.col("_metadata.file_path").alias(mark))
        return marked.join(files.withColumnRenamed("path", mark), mark, "left_semi").select(*names)


def target_bytes(total: int, files: int) -> int:
    """File size at which a store of ``total`` bytes has about ``files`` files, from 16 to 512 MB."""
    return int(min(max(total // max(files, 1), 16 << 20), 512 << 20))


def op3_compaction(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Appends ``documents`` in eight arrivals, compacts, and reads the last version back."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    store = ShardStore(spark, f"{shared_dir(spark)}/shards-{uuid.uuid4().hex[:12]}", docs.schema)
    store.append(docs, F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(8)))
    total = store.manifest().agg(F.coalesce(F.sum("bytes"), F.lit(0)).alias("n")).first()["n"]
    store.compact(target_bytes(total, int(spark.conf.get("spark.sql.shuffle.partitions"))))
    return store.read().select("doc_id", "lang", "source", "n_chars", F.octet_length("text").cast("long").alias("n_bytes"), F.md5(F.col("text").cast("binary")).alias("text_md5"))


OP3_SQL = "SELECT doc_id, lang, source, n_chars, CAST(strlen(text) AS BIGINT) AS n_bytes, md5(text) AS text_md5 FROM documents"
