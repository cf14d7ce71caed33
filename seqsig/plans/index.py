"""Stored indexes: versioned folders, insertion, deletion, rebuild and drift."""

from __future__ import annotations

import json
import time
import uuid

from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, SparkSession, functions as F

from .. import model
from ..operators.cluster import Codebook, train_codebook, with_assignment
from ..operators.score import bucket_of, few
from ..operators.search import Index
from ..operators.segment import line_dictionary, segment_dictionary, slide_segments
from ..operators.signature import encode_lines, piece_stats



def build_index(lines: DataFrame, width: int = 8, step: int = 1, book: Codebook | None = None, keep_lines: bool = True, **train) -> Index:
    """Lines to an index: dictionary and codebook (unless given), then one narrow encoding pass."""
    lines = lines.where(F.col("line").isNotNull())
    if book is None:
        book = train_codebook(line_dictionary(lines, width, step, even=True), weighted=True, even=True, **train)
    return Index(book, encode_lines(lines, book, step), piece_stats(lines, width, step), step, lines if keep_lines else None)


class Taken(RuntimeError):
    """Another writer has committed this version."""


class StoredIndex:
    """Versions of an index under `root`; the highest one is current.

    Rows lie in parts that are written once, under names of their own: `postings/part=<name>/bucket=<b>`, `stats`, `lines`,
    `deleted` and `codebook`. A version is one small JSON file `v=<n>` that names its parts, created without
    overwriting: readers see a whole version or none, of two writers of one version one fails and tries again, and what
    a writer leaves that dies before this step is named nowhere. Insertions add a part, deletions a list of ids; publish,
    compact and rebuild write anew and begin a generation.

    Postings are partitioned by a bucket of cid and sorted by cid within a file; a search reads the buckets of its own
    dimensions only.
    """

    def __init__(self, spark: SparkSession, root: str) -> None:
        self.spark, self.root = spark, root.rstrip("/")

    def _path(self, where: str):
        path = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(where)
        return path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()), path

    def versions(self) -> list[int]:
        fs, path = self._path(self.root)
        found = fs.listStatus(path) if fs.exists(path) else []
        return sorted(int(x.getPath().getName()[2:]) for x in found if x.getPath().getName().startswith("v=") and x.getLen())

    def state(self, version: int | None = None) -> dict:
        """What a version names: generation, codebook, parts, deleted, meta."""
        version = self.versions()[-1] if version is None else version
        fs, path = self._path(f"{self.root}/v={version:06d}")
        stream = fs.open(path)
        try:
            return json.loads(bytes(self.spark.sparkContext._jvm.org.apache.commons.io.IOUtils.toByteArray(stream)).decode())
        finally:
            stream.close()

    def commit(self, state: dict, version: int) -> int:
        fs, target = self._path(f"{self.root}/v={version:06d}")
        try:
            out = fs.create(target, False)
        except Py4JJavaError as e:
            raise Taken(f"version {version} was committed by another writer") from e
        out.write(bytearray(json.dumps(state).encode()))
        out.close()
        return version

    def _changed(self, change, tries: int = 20) -> int:
        """Commit change(current state); upon another writer's commit again upon that one's."""
        for turn in range(tries):
            version = self.versions()[-1]
            try:
                return self.commit(change(self.state(version)), version + 1)
            except Taken:
                if turn + 1 == tries:
                    raise
                time.sleep(0.1 * (turn + 1))

    def _part(self, index: Index) -> dict:
        """Write an index's rows as one part: its name, whether it has lines, its largest count and segment number."""
        name = uuid.uuid4().hex
        index.postings.select("cid", "piece_id", "n", bucket_of("cid").alias("bucket")).repartition("bucket").sortWithinPartitions("bucket", "cid", "piece_id").write.partitionBy("bucket").parquet(f"{self.root}/postings/part={name}")
        index.stats.sortWithinPartitions("n_segments").write.parquet(f"{self.root}/stats/part={name}")
        if index.lines is not None:
            index.lines.select("piece_id", "line").write.parquet(f"{self.root}/lines/part={name}")
        most = self._rows("postings", [name]).agg(F.max("n")).first()[0] if not index.stats.isEmpty() else 0
        longest = self._rows("stats", [name]).agg(F.max("n_segments")).first()[0]
        return {"name": name, "lines": index.lines is not None, "most": int(most or 0), "longest": int(longest or 0)}

    def _rows(self, kind: str, parts: list[str]) -> DataFrame:
        schema = {"postings": "cid int, piece_id long, n int, part string, bucket int", "stats": "piece_id long, n_beats int, n_segments int, part string", "lines": "piece_id long, line array<int>, part string"}[kind]
        return self.spark.read.schema(schema).option("basePath", f"{self.root}/{kind}").parquet(*(f"{self.root}/{kind}/part={x}" for x in parts)).drop("part")

    def publish(self, index: Index) -> int:
        """Write an index beside the current one and switch to it; the number of the generation that begins."""
        book, name = index.book, uuid.uuid4().hex
        book.frame(self.spark).write.parquet(f"{self.root}/codebook/part={name}")
        meta = {"width": book.width, "step": index.step, "identity": book.ids is not None, "distance": book.distance if isinstance(book.distance, str) else "custom", **{k: v for k, v in book.meta.items() if k != "distance"}}
        last = (self.versions() or [0])[-1]
        generation = self.state(last)["generation"] + 1 if last else 1
        self.commit({"generation": generation, "codebook": name, "parts": [self._part(index)], "deleted": [], "meta": meta}, last + 1)
        return generation

    def load(self, version: int | None = None, distance=None) -> Index:
        """A version's index. distance: the function that a codebook with a distance of one's own was made with."""
        state = self.state(version)
        meta = dict(state["meta"])
        width, step, identity = meta.pop("width"), meta.pop("step"), meta.pop("identity")
        if meta["distance"] == "custom":
            if distance is None:
                raise ValueError("the codebook was made with a distance of its own; give it to load()")
            meta["distance"] = distance
        frame = self.spark.read.schema(model.CODEBOOK).parquet(f"{self.root}/codebook/part={state['codebook']}")
        book = Codebook.identity(frame.select(F.transform("centre", lambda x: x.cast("int")).alias("seg"), "cid", "weight"), width, meta.pop("distance"), meta) if identity else Codebook.of(frame, width, **meta)
        parts = [x["name"] for x in state["parts"]]
        lines = self._rows("lines", parts) if all(x["lines"] for x in state["parts"]) else None
        index = Index(book, self._rows("postings", parts), self._rows("stats", parts), step, lines)
        if state["deleted"]:
            dead = self.spark.read.schema("piece_id long").parquet(*(f"{self.root}/deleted/part={x}" for x in state["deleted"])).distinct()
            index = delete_pieces(index, dead)
        else:
            index.most = max(x["most"] for x in state["parts"])
        return index

    def insert_frozen(self, new_lines: DataFrame) -> int:
        """Add pieces encoded with the existing centres; nothing present is read or rewritten. A repeated call that failed before its commit leaves no rows."""
        part = self._part(insert_frozen(self.load(), new_lines))
        return self._changed(lambda now: {**now, "parts": [*now["parts"], part]})

    def delete(self, ids: DataFrame) -> int:
        """Tombstones; compact() removes the rows. Pieces inserted later under such an id stay deleted until then."""
        name = uuid.uuid4().hex
        ids.select(F.col("piece_id").cast("long")).distinct().write.parquet(f"{self.root}/deleted/part={name}")
        return self._changed(lambda now: {**now, "deleted": [*now["deleted"], name]})

    def compact(self) -> int:
        """A new generation without the deleted pieces and with merged files; fails if another writer commits meanwhile."""
        version = self.versions()[-1]
        now = self.state(version)
        made = {**now, "generation": now["generation"] + 1, "parts": [self._part(self.load(version))], "deleted": []}
        self.commit(made, version + 1)
        return made["generation"]

    def rebuild(self, all_lines: DataFrame, **train) -> int:
        """Retrain on everything, beside the current version."""
        old = self.state()["meta"]
        return self.publish(build_index(all_lines, old["width"], old["step"], **train))


def insert_frozen(index: Index, new_lines: DataFrame) -> Index:
    """The postings and statistics that new pieces add under the existing centres."""
    return Index(index.book, encode_lines(new_lines, index.book, index.step), piece_stats(new_lines, index.book.width, index.step), index.step, new_lines)


def merged(a: Index, b: Index) -> Index:
    lines = a.lines.select("piece_id", "line").unionByName(b.lines.select("piece_id", "line")) if a.lines is not None and b.lines is not None else None
    return Index(a.book, a.postings.select("cid", "piece_id", "n").unionByName(b.postings.select("cid", "piece_id", "n")), a.stats.unionByName(b.stats), a.step, lines)


def delete_pieces(index: Index, ids: DataFrame) -> Index:
    dead = few(ids.select("piece_id").distinct())
    cut = lambda df: df.join(dead, "piece_id", "left_anti").select(df.columns) if df is not None else None
    return Index(index.book, cut(index.postings), cut(index.stats), index.step, cut(index.lines))


def index_size(index: Index) -> DataFrame:
    """(n_pieces, n_postings, dense_bytes, sparse_bytes): 4 bytes a count; 10 bytes a posting (2 cid, 6 piece, 2 n)."""
    n = index.stats.agg(F.count(F.lit(1)).alias("n_pieces"))
    p = index.postings.agg(F.count(F.lit(1)).alias("n_postings"))
    return n.crossJoin(p).select("n_pieces", "n_postings", (F.col("n_pieces") * 4 * index.book.size).alias("dense_bytes"), (F.col("n_postings") * 10).alias("sparse_bytes"))


def codebook_drift(index: Index, old_lines: DataFrame, new_lines: DataFrame) -> DataFrame:
    """(old_mean, new_mean, beyond_p99): mean nearest-centre distances, and the share of new segments beyond the old 99th percentile."""

    def measured(lines):
        return with_assignment(segment_dictionary(slide_segments(lines, index.book.width, index.step)), index.book).select("dist", "weight")

    mean = F.sum(F.col("dist") * F.col("weight")) / F.sum("weight")
    old, new = measured(old_lines).persist(), measured(new_lines)
    p99 = old.agg(F.percentile("dist", F.lit(0.99), F.col("weight")).alias("p99"), mean.alias("old_mean"))
    far = new.crossJoin(F.broadcast(p99)).agg(mean.alias("new_mean"), (F.sum(F.when(F.col("dist") > F.col("p99"), F.col("weight")).otherwise(0)) / F.sum("weight")).alias("beyond_p99"))
    return p99.select("old_mean").crossJoin(far)
