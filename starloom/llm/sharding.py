"""Shards by size-tiered compaction: arrivals are small immutable files, runs of like size are merged, each version is a manifest.

Rows are kept as they come: nulls in any column, empty and very long texts and rows that repeat included; an empty batch commits a version without
new rows. Columns may differ between batches: a version has all columns so far, null where a batch lacked them; a column whose type changes is refused."""

from __future__ import annotations

import json
import math
import time
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructField, StructType

from .common import shared_dir, table


class Conflict(RuntimeError):
    """Another writer has committed the version."""

    def __init__(self, version: int):
        super().__init__(f"version {version} was committed by another writer")


class ShardStore:
    """A folder of Parquet files and of numbered manifests that list the live ones.

    A reader takes the newest manifest and sees exactly its files. A writer first writes new files, then claims the next number by creating a file that must not exist, and
    renames the complete manifest to it; of two writers one wins, and the other reads again and tries with what the first has committed. Files that
    no kept manifest names are removed by `vacuum` alone, those of lost or refused jobs after a time of grace."""

    def __init__(self, spark: SparkSession, path: str, target_bytes: int = 128 << 20, fan_in: int = 4, smallest: int = 1 << 20, grace_seconds: float = 86_400):
        self.spark, self.path, self.target, self.fan_in, self.smallest, self.grace = spark, path.rstrip("/"), target_bytes, fan_in, smallest, grace_seconds

    def _fs(self, path: str):
        p = self.spark._jvm.org.apache.hadoop.fs.Path(path)
        return p.getFileSystem(self.spark._jsc.hadoopConfiguration()), p

    def versions(self) -> list[int]:
        fs, p = self._fs(f"{self.path}/manifest")
        if not fs.exists(p):
            return []
        return sorted(int(n[1:-5]) for n in (s.getPath().getName() for s in fs.listStatus(p)) if n.startswith("v") and n.endswith(".json"))

    def manifest(self, version: int | None = None) -> dict:
        """version, schema (JSON) and shards: file, bytes, rows. No commit yet: version 0 without shards."""
        have = self.versions()
        if not have:
            return {"version": 0, "schema": None, "shards": []}
        fs, p = self._fs(f"{self.path}/manifest/v{version or have[-1]:09d}.json")
        stream = fs.open(p)
        try:
            return json.loads(self.spark._jvm.org.apache.commons.io.IOUtils.toString(stream, "UTF-8"))
        finally:
            stream.close()

    def commit(self, base: dict, shards: list[dict], schema: str) -> dict:
        """The manifest after `base`; fails if another writer was first."""
        new = {"version": base["version"] + 1, "schema": schema, "shards": shards}
        if (self.versions() or [0])[-1] >= new["version"]:
            raise Conflict(new["version"])
        fs, claim = self._fs(f"{self.path}/manifest/.claim-{new['version']:09d}")
        if not self._claim(fs, claim):
            raise Conflict(new["version"])
        _, draft = self._fs(f"{self.path}/manifest/.draft-{uuid.uuid4().hex}")
        out = fs.create(draft, False)
        out.write(bytearray(json.dumps(new).encode()))
        out.close()
        _, final = self._fs(f"{self.path}/manifest/v{new['version']:09d}.json")
        if fs.exists(final) or not fs.rename(draft, final):
            fs.delete(draft, False)
            raise Conflict(new["version"])
        return new

    def _claim(self, fs, claim) -> bool:
        """Whether this writer may write the version. A claim whose writer was lost before its manifest came is void after the time of grace."""
        from py4j.protocol import Py4JJavaError

        for _ in range(2):
            try:
                fs.create(claim, False).close()
                return True
            except Py4JJavaError as e:
                if "Exist" not in e.java_exception.getClass().getName():
                    raise
                try:
                    age = time.time() - fs.getFileStatus(claim).getModificationTime() / 1000
                except Py4JJavaError:
                    return False
                if age < self.grace:
                    return False
                fs.delete(claim, False)
        return False

    def _retry(self, make, tries: int = 20) -> dict:
        """Commit what `make` makes of the newest manifest, again on the next one after another writer's commit."""
        for k in range(tries):
            base = self.manifest()
            got = make(base)
            if got is None:
                return base
            try:
                return self.commit(base, *got)
            except Conflict:
                time.sleep(0.05 * (k + 1))
        raise Conflict(self.manifest()["version"] + 1)

    @staticmethod
    def merged(old: str | None, new: StructType) -> str:
        """All fields of both, each nullable; a field whose type differs is refused."""
        have = {f.name: f for f in (StructType.fromJson(json.loads(old)).fields if old else [])}
        for f in new.fields:
            if f.name in have and have[f.name].dataType != f.dataType:
                raise ValueError(f"column {f.name} is {f.dataType.simpleString()}, not {have[f.name].dataType.simpleString()} as before")
            have.setdefault(f.name, StructField(f.name, f.dataType, True))
        return StructType(list(have.values())).json()

    def _files(self, folder: str, schema) -> list[dict]:
        """Files of a folder with their sizes and row counts, from file metadata."""
        rows = self.spark.read.schema(schema).parquet(folder).groupBy(F.col("_metadata.file_path").alias("file"), F.col("_metadata.file_size").alias("bytes")).agg(F.count("*").alias("rows")).collect()
        return sorted(({"file": r["file"], "bytes": r["bytes"], "rows": r["rows"]} for r in rows), key=lambda x: x["file"])

    def append(self, arrivals: DataFrame) -> dict:
        """Write arrivals as they come, one file a task, and commit them."""
        self.merged(self.manifest()["schema"], arrivals.schema)  # refuses a different type before anything is written
        folder = f"{self.path}/shards/{uuid.uuid4().hex}"
        arrivals.write.parquet(folder)
        new = self._files(folder, arrivals.schema)
        return self._retry(lambda base: (base["shards"] + new, self.merged(base["schema"], arrivals.schema)))

    def tier(self, size: int) -> int:
        """0 for files up to `smallest` bytes, one more for every factor of fan_in."""
        return max(0, math.ceil(math.log(max(size, 1) / self.smallest, self.fan_in)))

    def runs(self, shards: list[dict]) -> list[list[dict]]:
        """Groups of at least two and up to about a target's worth of files to merge: tiers with fan_in files or more under the target size, smallest first."""
        small = [s for s in shards if s["bytes"] < self.target * 3 // 4]
        tiers: dict[int, list[dict]] = {}
        for s in sorted(small, key=lambda s: (s["bytes"], s["file"])):
            tiers.setdefault(self.tier(s["bytes"]), []).append(s)
        out = []
        for t in sorted(tiers):
            if len(tiers[t]) < self.fan_in:
                continue
            run, size = [], 0
            for s in tiers[t]:
                if run and size + s["bytes"] > self.target * 5 // 4:
                    out.append(run)
                    run, size = [], 0
                run.append(s)
                size += s["bytes"]
            out.append(run)
        return [r for r in out if len(r) > 1]

    def compact(self, most_rounds: int = 20) -> dict:
        """Merge like-sized runs, round after round, until no tier is full; each round is one commit. Rows are copied, never shuffled.

        A round whose files another writer has merged meanwhile is given up; its own files go with the next vacuum."""
        for _ in range(most_rounds):
            base = self.manifest()
            todo = self.runs(base["shards"])
            if not todo:
                break
            schema = StructType.fromJson(json.loads(base["schema"]))
            folder = f"{self.path}/shards/{uuid.uuid4().hex}"
            parts = [self.spark.read.schema(schema).parquet(*(s["file"] for s in run)).coalesce(1) for run in todo]
            while len(parts) > 1:  # a balanced union: one task, and so one file, for each run
                parts = [a.unionByName(b[0]) if b else a for a, *b in (parts[i : i + 2] for i in range(0, len(parts), 2))]
            parts[0].write.parquet(folder)
            fresh = self._files(folder, schema)
            gone = {s["file"] for run in todo for s in run}
            if sum(f["rows"] for f in fresh) != sum(s["rows"] for run in todo for s in run):
                raise RuntimeError("a merge lost rows")

            def swapped(now, fresh=fresh, gone=gone):
                if not gone <= {s["file"] for s in now["shards"]}:
                    return None
                return [s for s in now["shards"] if s["file"] not in gone] + fresh, now["schema"]

            self._retry(swapped)
        return self.manifest()

    def vacuum(self, keep: int = 1) -> int:
        """Delete data files that none of the newest `keep` manifests lists, older manifests and drafts; the number of data files deleted.

        A file that no manifest has ever listed may belong to a writer at work: it goes only once it is older than the time of grace."""
        versions = self.versions()
        if not versions:
            return 0
        live = {s["file"] for v in versions[-keep:] for s in self.manifest(v)["shards"]}
        listed = {s["file"] for v in versions[:-keep] for s in self.manifest(v)["shards"]}
        plain = lambda f: f.split(":", 1)[-1].lstrip("/")  # noqa: E731  one form of a path, whatever its scheme
        live, listed = {plain(f) for f in live}, {plain(f) for f in listed}
        deleted, old = 0, time.time() - self.grace
        fs, top = self._fs(f"{self.path}/shards")
        for folder in fs.listStatus(top) if fs.exists(top) else []:
            left = 0
            for f in fs.listStatus(folder.getPath()) if folder.isDirectory() else []:
                name, data = plain(f.getPath().toString()), f.getPath().getName().endswith(".parquet")
                if data and name not in live and (name in listed or f.getModificationTime() / 1000 < old):
                    deleted += bool(fs.delete(f.getPath(), False))
                elif data:
                    left += 1
            if not left and folder.getModificationTime() / 1000 < old:
                fs.delete(folder.getPath(), True)
        for v in versions[:-keep]:
            for name in (f"v{v:09d}.json", f".claim-{v:09d}"):
                fs.delete(self._fs(f"{self.path}/manifest/{name}")[1], False)
        for f in fs.listStatus(self._fs(f"{self.path}/manifest")[1]):
            if f.getPath().getName().startswith(".draft-") and f.getModificationTime() / 1000 < old:
                fs.delete(f.getPath(), False)
        return deleted

    def read(self, version: int | None = None) -> DataFrame:
        """The rows of a version (the newest by default) and nothing else."""
        m = self.manifest(version)
        schema = StructType.fromJson(json.loads(m["schema"])) if m["schema"] else StructType([])
        if not m["shards"]:
            return self.spark.createDataFrame([], schema)
        return self.spark.read.schema(schema).parquet(*(s["file"] for s in m["shards"]))


def op6_size_tiered_shards(spark: SparkSession, sf_dir: str, batches: int = 4) -> DataFrame:
    """All documents arrive in four batches, one commit each; after each one full tiers are merged and what no version needs is removed; then the last version is read."""
    docs = table(spark, sf_dir, "documents")
    store = ShardStore(spark, f"{shared_dir(spark)}/shards-{uuid.uuid4().hex}")
    for k in range(batches):
        store.append(docs.where(F.pmod(F.xxhash64("doc_id"), F.lit(batches)) == k))
        store.compact()
        store.vacuum()
    return store.read().select("doc_id", "lang", "source", "n_chars", F.octet_length("text").cast("long").alias("n_bytes"), F.md5(F.col("text").cast("binary")).alias("text_md5"))


QUERIES = {"op6_size_tiered_shards": op6_size_tiered_shards}
SQL = {"op6_size_tiered_shards": "SELECT doc_id, lang, source, n_chars, strlen(text)::BIGINT AS n_bytes, md5(text) AS text_md5 FROM documents"}
