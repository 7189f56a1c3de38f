"""Versioned states on Parquet files: copy-on-write of touched files, a manifest per version, optimistic commits."""

from __future__ import annotations

import json
import uuid
from functools import reduce

from py4j.protocol import Py4JJavaError
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


class CommitConflict(Exception):
    """Another writer committed first."""


class SnapshotStore:
    """path/manifest-<version>.json lists the files of every relation; files are never changed."""

    def __init__(self, spark: SparkSession, path: str) -> None:
        self.spark, self.path = spark, path.rstrip("/")
        jvm = spark._jvm
        self._path = jvm.org.apache.hadoop.fs.Path
        self._fs = self._path(self.path).getFileSystem(spark._jsc.hadoopConfiguration())

    # files

    def _write_text(self, name: str, text: str) -> bool:
        """Create a whole file at once; False if it exists.

        The draft becomes the file by a step that fails if there is one: a hard link on a local file system, elsewhere
        a rename without overwriting, which is atomic where the file system's rename is. Stores without such a rename
        need one writer at a time.
        """
        draft, final = self._path(f"{self.path}/.{name}.{uuid.uuid4().hex}"), self._path(f"{self.path}/{name}")
        out = self._fs.create(draft, False)
        out.write(bytearray(text.encode()))
        out.close()
        jvm = self.spark._jvm
        try:
            if self._fs.getUri().getScheme() == "file":
                files = jvm.java.nio.file.Files
                files.createLink(*[jvm.java.io.File(p.toUri().getPath()).toPath() for p in (final, draft)])
                self._fs.delete(draft, False)
            else:
                context = jvm.org.apache.hadoop.fs.FileContext.getFileContext(self._fs.getUri(), self.spark._jsc.hadoopConfiguration())
                kind = getattr(jvm.org.apache.hadoop.fs, "Options$Rename")
                context.rename(draft, final, self.spark.sparkContext._gateway.new_array(kind, 0))
        except Py4JJavaError as e:
            self._fs.delete(draft, False)
            if "FileAlreadyExists" in str(e.java_exception):
                return False
            raise
        return True

    def _read_text(self, name: str) -> str:
        return "\n".join(r[0] for r in self.spark.read.text(f"{self.path}/{name}", wholetext=True).collect())

    def version(self) -> int:
        if not self._fs.exists(self._path(self.path)):
            return 0
        names = [s.getPath().getName() for s in self._fs.listStatus(self._path(self.path))]
        return max([int(n[9:-5]) for n in names if n.startswith("manifest-") and n.endswith(".json")], default=0)

    def manifest(self, version: int | None = None) -> dict:
        return json.loads(self._read_text(f"manifest-{version or self.version()}.json"))

    def read(self, version: int | None = None) -> dict[str, DataFrame]:
        """The relations of a version."""
        return {name: self._frame(entry) for name, entry in self.manifest(version)["relations"].items()}

    def _frame(self, entry: dict) -> DataFrame:
        from pyspark.sql.types import StructType

        schema = StructType.fromJson(entry["schema"])
        return self.spark.read.schema(schema).parquet(*entry["files"]) if entry["files"] else self.spark.createDataFrame([], schema)

    # commits

    def _new_files(self, name: str, df: DataFrame) -> list[str]:
        folder = f"{self.path}/{name}/{uuid.uuid4().hex}"
        df.write.parquet(folder)
        return [s.getPath().toString() for s in self._fs.listStatus(self._path(folder)) if s.getPath().getName().endswith(".parquet") and s.getLen() > 0]

    def create(self, state: dict[str, DataFrame], keys: dict[str, tuple[str, ...]]) -> int:
        relations = {n: {"files": self._new_files(n, df), "schema": json.loads(df.schema.json()), "key": list(keys[n])} for n, df in state.items()}
        return self._publish(0, relations)

    def _publish(self, base: int, relations: dict) -> int:
        if not self._write_text(f"manifest-{base + 1}.json", json.dumps({"version": base + 1, "relations": relations})):
            raise CommitConflict(f"version {base + 1} exists")
        return base + 1

    def commit(self, state: dict[str, DataFrame], base_version: int, changed: list[str] | None = None) -> int:
        """Write the relations that a session changed. Only files with a changed or removed row are written anew."""
        if self.version() != base_version:
            raise CommitConflict(f"the store is at version {self.version()}, not {base_version}")
        relations = self.manifest(base_version)["relations"]
        for name in changed if changed is not None else list(state):
            entry = relations[name]
            relations[name] = entry | {"files": self._rewritten(name, entry, state[name])}
        return self._publish(base_version, relations)

    def _rewritten(self, name: str, entry: dict, after: DataFrame) -> list[str]:
        """The relation's files after a change: the untouched ones, and new ones with the other rows."""
        before, key = self._frame(entry), entry["key"]
        columns = before.columns
        old = before.select(*[F.col(k).alias(f"__k{i}") for i, k in enumerate(key)], *_fingerprint(columns, "was"), F.col("_metadata.file_path").alias("__file"))
        new = after.select(*key, *_fingerprint(columns, "is"))
        same = reduce(lambda a, b: a & b, [F.col(k).eqNullSafe(F.col(f"__k{i}")) for i, k in enumerate(key)])
        joined = old.join(new, same, "left")
        moved = joined.where("__is0 is null or __is0 <> __was0 or __is1 <> __was1")
        # one small row for each touched file; a manifest lists them all anyway
        touched = [r[0] for r in moved.select("__file").distinct().collect()]
        gone = {self._decoded(t) for t in touched}
        kept = [f for f in entry["files"] if self._path(f).toUri().getPath() not in gone]
        home = old.select(*[f"__k{i}" for i in range(len(key))], "__file")
        rows = after.join(home, same, "left").where(F.col("__file").isNull() | F.col("__file").isin(touched) if touched else F.col("__file").isNull())
        return kept + self._new_files(name, rows.select(*columns))

    def _decoded(self, uri: str) -> str:
        """The path of a file as Spark's metadata column names it, which is URL-encoded."""
        return self._path(self.spark._jvm.java.net.URI(uri)).toUri().getPath()

    def vacuum(self, keep: int = 1) -> int:
        """Delete manifests before the last `keep` and files that no remaining manifest lists; the number of files deleted."""
        last = self.version()
        versions = range(max(1, last - keep + 1), last + 1)
        held = {self._path(f).toUri().getPath() for v in versions for e in self.manifest(v)["relations"].values() for f in e["files"]}
        deleted = 0
        for name in self.manifest(last)["relations"]:
            for folder in self._fs.listStatus(self._path(f"{self.path}/{name}")):
                for f in self._fs.listStatus(folder.getPath()):
                    if f.getPath().getName().endswith(".parquet") and f.getPath().toUri().getPath() not in held:
                        deleted += bool(self._fs.delete(f.getPath(), False))
        for v in range(1, versions.start):
            self._fs.delete(self._path(f"{self.path}/manifest-{v}.json"), False)
        return deleted


def _fingerprint(columns: list[str], name: str) -> list[Column]:
    """128 bits of a row. Hashes pass over nulls, so marks of the nulls are hashed too."""
    values = [F.col(c) for c in columns] + [F.col(c).isNull() for c in columns]
    return [F.xxhash64(F.lit(seed), *values).alias(f"__{name}{seed}") for seed in (0, 1)]
