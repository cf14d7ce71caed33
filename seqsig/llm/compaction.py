"""Size-tiered compaction of sharded tables, with DataFrame functions only.

A table is a folder with immutable shards (`data/__folder=<name>/__shard=<first arrival>`, one folder a write, under a
name of its own) and versions: `manifest/v=<version>` is one small file that names the folder `manifest/rows-<name>`,
which holds one row a shard: shard, folder, n_rows, n_bytes, arrivals. That file is created without overwriting, so of
two writers of one version one fails; readers see a whole version or none. What a writer leaves that dies before this
step is named by no version and in nobody's way; `vacuum` removes it after a day. Arrivals append small shards;
compaction groups runs of `fan` neighbouring shards of one size tier, tier by tier until nothing merges, then writes
each new shard once; a new shard holds fan times the target size at most. Old shards stay until `vacuum`, so a reader
of an older version is undisturbed and a lost executor only repeats its tasks.

Planning is windows over the manifest, within segments of 4096 arrivals, so no task holds an unbounded part of it. A
null arrival number counts as -1. Rows with equal arrival numbers, of one append or several, are one arrival; repeated
rows stay as often as they came; ties of size go by arrival number; texts of any length are carried along whole. An
empty table gives an empty manifest. Other columns, whatever their names, are carried along unread (the table's own
are `__shard` and `__folder`).
"""

from __future__ import annotations

import time
import uuid

from py4j.protocol import Py4JJavaError
from pyspark.sql import Column, DataFrame, SparkSession, Window, functions as F, types as T

from . import common as C

MANIFEST = "shard long, folder string, n_rows long, n_bytes long, arrivals long"
SEGMENT = 4096
STALE = 600  # seconds after which a version file without content is taken for a dead writer's
ORPHAN = 86_400


def _fs(spark: SparkSession, where: str):
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(where)
    return path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), path


class Taken(RuntimeError):
    """Another writer has committed this version."""


class ShardedTable:
    """One table under `root`; every change commits a new version."""

    def __init__(self, spark: SparkSession, root: str) -> None:
        self.spark, self.root, self.schema = spark, root.rstrip("/"), None

    def _listed(self) -> list[tuple[int, int, float]]:
        """(version, bytes, age in seconds) of every version file."""
        fs, path = _fs(self.spark, f"{self.root}/manifest")
        if not fs.exists(path):
            return []
        found = [(x.getPath().getName(), x.getLen(), time.time() - x.getModificationTime() / 1000) for x in fs.listStatus(path)]
        return sorted((int(name[2:]), size, age) for name, size, age in found if name.startswith("v="))

    def versions(self) -> list[int]:
        return [v for v, size, _ in self._listed() if size]

    def _rows_at(self, version: int) -> str:
        fs, path = _fs(self.spark, f"{self.root}/manifest/v={version:08d}")
        stream = fs.open(path)
        try:
            return bytes(self.spark.sparkContext._jvm.org.apache.commons.io.IOUtils.toByteArray(stream)).decode()
        finally:
            stream.close()

    def manifest(self, version: int | None = None) -> DataFrame:
        version = self.versions()[-1] if version is None else version
        return self.spark.read.schema(MANIFEST).parquet(f"{self.root}/manifest/{self._rows_at(version)}")

    def _next(self) -> int:
        """The number of the next version; a version file that its writer left empty long ago is passed over."""
        found = self._listed()
        if found and not found[-1][1] and found[-1][2] < STALE:
            raise Taken(f"version {found[-1][0]} is being committed by another writer")
        return found[-1][0] + 1 if found else 1

    def commit(self, rows: DataFrame, version: int) -> None:
        """Write the manifest under its own name, then create the version file, which must not exist."""
        name = f"rows-{uuid.uuid4().hex}"
        rows.select(*(F.col(c.split()[0]).cast(c.split()[1]) for c in MANIFEST.split(", "))).write.parquet(f"{self.root}/manifest/{name}")
        fs, target = _fs(self.spark, f"{self.root}/manifest/v={version:08d}")
        try:
            out = fs.create(target, False)
        except Py4JJavaError as e:
            fs.delete(_fs(self.spark, f"{self.root}/manifest/{name}")[1], True)
            raise Taken(f"version {version} was committed by another writer") from e
        out.write(bytearray(name.encode()))
        out.close()

    def _write(self, df: DataFrame) -> str:
        folder = f"w{uuid.uuid4().hex}"
        df.write.partitionBy("__shard").option("compression", "zstd").parquet(f"{self.root}/data/__folder={folder}")
        return folder

    def append(self, df: DataFrame, arrival: Column, size: Column, tries: int = 20) -> int:
        """Every arrival number becomes one small shard. Input in arrival order needs no shuffle; other input only makes more files a shard.

        If another writer commits first, the same shards are committed again upon its version.
        """
        self.schema = df.schema
        folder = self._write(df.withColumn("__shard", F.coalesce(arrival.cast("long"), F.lit(-1))))
        new = self._read([folder], df.schema).withColumn("__bytes", size).groupBy("__shard").agg(F.count(F.lit(1)).alias("n_rows"), F.coalesce(F.sum("__bytes"), F.lit(0)).alias("n_bytes"))
        new = C.materialise(new.select(F.col("__shard").alias("shard"), F.lit(folder).alias("folder"), "n_rows", "n_bytes", F.lit(1).cast("long").alias("arrivals")), "new")
        for turn in range(tries):
            try:
                version, base = self._next(), self.versions()
                self.commit(self.manifest(base[-1]).union(new) if base else new, version)
                return version
            except Taken:
                if turn + 1 == tries:
                    raise
                time.sleep(0.1 * (turn + 1))

    def _read(self, folders: list[str], schema: T.StructType | None) -> DataFrame:
        """All rows of these folders, with __folder and __shard."""
        reader = self.spark.read.option("basePath", f"{self.root}/data")
        if schema is not None:
            reader = reader.schema(T.StructType([*schema.fields, T.StructField("__folder", T.StringType()), T.StructField("__shard", T.LongType())]))
        return reader.parquet(*(f"{self.root}/data/__folder={x}" for x in folders)).withColumn("__shard", F.col("__shard").cast("long"))

    def plan(self, base: int, fan: int, target: int, rounds: int = 16, version: int | None = None) -> DataFrame:
        """(shard, folder, n_rows, n_bytes, arrivals, into): where each present shard goes; alone where into = shard and nothing joins it.

        A shard's tier is the number of base * fan^k (k = 0, 1, ...) that its bytes reach. In each round runs of
        `fan` neighbours of one tier, below the target size, become one shard named after the first.
        """
        now = self.manifest(version)
        state = now.select("shard", "folder", F.col("shard").alias("into"), F.col("n_bytes").alias("b"))
        level = sum((F.when(F.col("b") >= F.lit(base * fan**k), 1).otherwise(0) for k in range(24) if base * fan**k < 1 << 62), F.lit(0))
        for _ in range(rounds):
            groups = state.groupBy("into").agg(F.sum("b").alias("b")).withColumn("tier", F.when(F.col("b") >= target, -1).otherwise(level))
            w = Window.partitionBy("tier", F.floor(F.col("into") / SEGMENT)).orderBy("into")
            run = groups.withColumn("run", F.floor((F.row_number().over(w) - 1) / fan))
            of_run = Window.partitionBy("tier", F.floor(F.col("into") / SEGMENT), "run")
            run = run.withColumn("n", F.count(F.lit(1)).over(of_run)).withColumn("to", F.min("into").over(of_run))
            moves = C.materialise(run.select("into", F.when((F.col("tier") >= 0) & (F.col("n") == fan), F.col("to")).otherwise(F.col("into")).alias("to")), "moves")
            if moves.where("`into` <> `to`").isEmpty():
                break
            state = C.materialise(state.join(moves, "into").select("shard", "folder", F.col("to").alias("into"), "b"), "plan")
        return now.join(state.select("shard", "folder", "into"), ["shard", "folder"])

    def compact(self, base: int = 256 << 10, fan: int = 4, target: int = 32 << 20) -> int:
        """Merge until no tier holds a run; commits a new version if anything merged. Raises Taken if another writer commits first."""
        version, following = self.versions()[-1], self._next()
        plan = C.materialise(self.plan(base, fan, target, version=version), "merges")
        sizes = plan.groupBy("into").agg(F.count(F.lit(1)).alias("parts"), F.sum("n_rows").alias("n_rows"), F.sum("n_bytes").alias("n_bytes"), F.sum("arrivals").alias("arrivals"), F.max("folder").alias("folder"))
        made = C.materialise(sizes, "made")
        if made.where("parts > 1").isEmpty():
            return version
        moving = plan.join(made.where("parts > 1").select("into"), "into", "left_semi").select(F.col("shard").alias("__shard"), F.col("folder").alias("__folder"), F.col("into").alias("__into"))
        rows = self._present(version).join(C.small(moving), ["__shard", "__folder"]).drop("__folder", "__shard").withColumnRenamed("__into", "__shard")
        folder = self._write(rows.repartition("__shard"))
        self.commit(made.select(F.col("into").alias("shard"), F.when(F.col("parts") > 1, F.lit(folder)).otherwise(F.col("folder")).alias("folder"), "n_rows", "n_bytes", "arrivals"), following)
        return following

    def _present(self, version: int | None = None) -> DataFrame:
        """All rows of the folders that a version names, with __folder and __shard; one scan, however many folders there are."""
        now = self.manifest(version)
        folders = sorted(r["folder"] for r in now.select("folder").distinct().collect())  # one name a write still in use
        if folders:
            return self._read(folders, self.schema)
        like = self.spark.createDataFrame([], self.schema or T.StructType([]))  # an empty table has no files to tell its columns
        return like.select("*", F.lit(None).cast("string").alias("__folder"), F.lit(None).cast("long").alias("__shard"))

    def rows(self, version: int | None = None) -> DataFrame:
        """All rows of a version, with __folder and __shard."""
        now = self.manifest(version).select(F.col("shard").alias("__shard"), F.col("folder").alias("__folder"))
        return self._present(version).join(C.small(now), ["__shard", "__folder"], "left_semi")

    def vacuum(self, keep: int = 1, orphan: int = ORPHAN) -> None:
        """Drop versions older than the last `keep`, and what no version that stays names: at once where a dropped version named it, else after `orphan` seconds."""
        versions = self.versions()
        named = lambda vs: {r["folder"] for v in vs for r in self.manifest(v).select("folder").distinct().collect()}
        dropped = named(versions[:-keep])
        stay, rows = named(versions[-keep:]), {self._rows_at(v) for v in versions[-keep:]}
        for v in versions[:-keep]:
            for where in (f"manifest/v={v:08d}", f"manifest/{self._rows_at(v)}"):
                fs, path = _fs(self.spark, f"{self.root}/{where}")
                fs.delete(path, True)
        for part, head, used, mine in (("data", "__folder=", stay, dropped), ("manifest", "", rows, set())):
            fs, path = _fs(self.spark, f"{self.root}/{part}")
            for x in fs.listStatus(path) if fs.exists(path) else []:
                name = x.getPath().getName().removeprefix(head)
                old = time.time() - x.getModificationTime() / 1000 > orphan
                if not name.startswith("v=") and name not in used and (name in mine or old):
                    fs.delete(x.getPath(), True)


def compacted(docs: DataFrame, per_arrival: int = 256, base: int = 256 << 10, fan: int = 4, target: int = 32 << 20, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs as arrivals of `per_arrival` consecutive ids, appended and compacted; read back with the shard each row is in.

    doc_id, shard, shard_rows, shard_bytes, arrivals, text_sha256 (null for null text).
    """
    spark = docs.sparkSession
    table = ShardedTable(spark, f"{C.shared_dir(spark)}/seqsig-shards-{uuid.uuid4().hex}")
    fs, path = _fs(spark, table.root)
    fs.deleteOnExit(path)
    table.append(docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")), F.floor(F.col("doc_id") / per_arrival), F.coalesce(F.octet_length("text"), F.lit(0)))
    table.compact(base, fan, target)
    shards = table.manifest().select(F.col("shard").alias("__shard"), F.col("folder").alias("__folder"), F.col("n_rows").alias("shard_rows"), F.col("n_bytes").alias("shard_bytes"), "arrivals")
    return table._present().join(C.small(shards), ["__shard", "__folder"]).select("doc_id", F.col("__shard").alias("shard"), "shard_rows", "shard_bytes", "arrivals", F.sha2("text", 256).alias("text_sha256"))
