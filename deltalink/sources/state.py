"""Versioned state on plain Parquet: a version is a list of bucket folders, published by a marker that is written last."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = ("records", "postings", "edges", "assign", "metrics")
_KEY = {"records": "record_id", "postings": "key", "edges": "src", "assign": "record_id"}


class VersionedState:
    """Tables of a linker by version, hash-bucketed on their join key.

    Version n has its own folder with the buckets that differ from version n - 1, and a manifest that names the
    version of each bucket's folder (buckets x tables entries, whatever the data). A version exists once its marker
    does: markers are numbered and never replaced, so a crash at any moment leaves the last whole version in force.
    Orphan folders are overwritten by the next attempt. There is a single writer.
    """

    def __init__(self, spark: SparkSession, path: str, buckets: int = 8):
        self.spark, self.path, self.buckets = spark, path.rstrip("/"), buckets

    def _fs(self, path: str):
        jvm = self.spark.sparkContext._jvm
        p = jvm.org.apache.hadoop.fs.Path(path)
        return p.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()), p

    def current(self) -> int | None:
        fs, p = self._fs(f"{self.path}/_versions")
        if not fs.exists(p):
            return None
        done = [int(x.getPath().getName()) for x in fs.listStatus(p) if fs.exists(self._fs(f"{x.getPath()}/_SUCCESS")[1])]
        return max(done, default=None)

    def _manifest(self, version: int | None) -> dict[str, dict[str, int]]:
        if version is None:
            return {}
        return json.loads(self.spark.read.text(f"{self.path}/_versions/{version}", wholetext=True).first()[0])

    def bucket_of(self, name: str, key=None):
        return F.pmod(F.xxhash64(key or _KEY[name]), F.lit(self.buckets)).cast("int")

    def publish(self, tables: dict[str, DataFrame], touched: dict[str, set[int]] | None = None) -> int:
        """A new version. ``touched`` names the buckets of a table that may differ from the version before; a table
        that it doesn't name is written whole."""
        before = self.current()
        version = (before or 0) + 1
        manifest = self._manifest(before)
        for name, df in tables.items():
            at = f"{self.path}/v={version}/{name}"
            if name not in _KEY:
                df.write.mode("overwrite").parquet(at)
                manifest[name] = {"*": version}
                continue
            only = (touched or {}).get(name) if name in manifest else None
            df = df.withColumn("bucket", self.bucket_of(name))
            if only is not None:
                df = df.where(F.col("bucket").isin(sorted(only)))
            df.repartition("bucket").write.mode("overwrite").partitionBy("bucket").parquet(at)
            manifest[name] = dict(manifest.get(name, {})) if only is not None else {}
            fs, p = self._fs(at)
            written = {x.getPath().getName().partition("=")[2] for x in fs.listStatus(p) if x.getPath().getName().startswith("bucket=")}
            for b in map(str, range(self.buckets) if only is None else only):
                manifest[name].pop(b, None)
                if b in written:
                    manifest[name][b] = version
            manifest[name]["schema"] = df.drop("bucket").schema.json()
        text = self.spark.range(1).select(F.lit(json.dumps(manifest)).alias("value"))
        text.coalesce(1).write.mode("overwrite").text(f"{self.path}/_versions/{version}")
        return version

    def written(self, version: int) -> dict[str, int]:
        """How many bucket folders of each table a version brought."""
        return {name: sum(v == version for v in of.values()) for name, of in self._manifest(version).items()}

    def read(self, name: str, version: int | None = None, buckets: set[int] | None = None) -> DataFrame:
        """A table, or only some of its buckets."""
        of = self._manifest(version or self.current())[name]
        if "*" in of:
            return self.spark.read.parquet(f"{self.path}/v={of['*']}/{name}")
        from pyspark.sql.types import StructType

        schema = StructType.fromJson(json.loads(of["schema"]))
        paths = [f"{self.path}/v={v}/{name}/bucket={b}" for b, v in sorted(of.items()) if b != "schema" and (buckets is None or int(b) in buckets)]
        if not paths:
            return self.spark.createDataFrame([], schema)
        return self.spark.read.schema(schema).parquet(*paths)

    def touched(self, name: str, keys: DataFrame, version: int | None = None) -> DataFrame:
        """The rows with one of the keys, from the buckets that these fall in."""
        key = _KEY[name]
        return self.read(name, version, self.buckets_of(name, keys)).join(keys.select(key).distinct(), key, "left_semi")

    def buckets_of(self, name: str, keys: DataFrame) -> set[int]:
        """The buckets that some keys fall in: at most all of them, whatever the number of keys."""
        return {r[0] for r in keys.select(self.bucket_of(name).alias("b")).distinct().collect()}
