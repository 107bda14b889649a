"""A copy-on-write store: bucket folders and a manifest that names the live version of each."""

from __future__ import annotations

import json
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


@dataclass
class VersionedStore:
    """``root/v=<n>/bucket=<b>``; ``manifest-<n>.json`` becomes visible by one rename. Writers take turns."""

    spark: SparkSession
    root: str
    buckets: int = 16
    key: str = "doc"

    def _fs(self):
        jvm = self.spark.sparkContext._jvm
        path = jvm.org.apache.hadoop.fs.Path(self.root)
        return path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()), jvm.org.apache.hadoop.fs.Path

    def bucket(self) -> Column:
        return F.pmod(F.xxhash64(self.key), F.lit(self.buckets)).cast("int")

    def versions(self) -> list[int]:
        fs, path = self._fs()
        if not fs.exists(path(self.root)):
            return []
        names = [s.getPath().getName() for s in fs.listStatus(path(self.root))]
        return sorted(int(n[9:-5]) for n in names if n.startswith("manifest-") and n.endswith(".json"))

    def manifest(self, version: int | None = None) -> dict:
        """{version, buckets: {bucket: version}} of the live (or a named) version."""
        known = self.versions()
        if not known:
            return {"version": 0, "buckets": {}}
        text = self.spark.read.text(f"{self.root}/manifest-{version or known[-1]}.json", wholetext=True).first()[0]
        out = json.loads(text)
        return {"version": out["version"], "buckets": {int(k): v for k, v in out["buckets"].items()}}

    def publish(self, df: DataFrame, touched: list[int] | None = None) -> dict:
        """Write the touched buckets (all, if null) as a new version, then publish it; returns the manifest.

        Until the rename readers see the old version; an interrupted write leaves unreferenced files only.
        """
        old = self.manifest()
        version = old["version"] + 1
        rows = df.withColumn("bucket", self.bucket())
        if touched is not None:
            rows = rows.where(F.col("bucket").isin(touched)) if touched else rows.where(F.lit(False))
        rows.write.partitionBy("bucket").parquet(f"{self.root}/v={version}")
        fs, path = self._fs()
        made = [int(s.getPath().getName()[7:]) for s in fs.listStatus(path(f"{self.root}/v={version}")) if s.getPath().getName().startswith("bucket=")]
        live = dict(old["buckets"])
        for b in range(self.buckets) if touched is None else touched:
            live.pop(b, None)
        live |= {b: version for b in made}
        new = {"version": version, "buckets": live}
        part = f"{self.root}/.manifest-{version}.part"
        out = fs.create(path(part), True)
        out.write(bytearray(json.dumps(new).encode()))
        out.close()
        if not fs.rename(path(part), path(f"{self.root}/manifest-{version}.json")):
            raise OSError(f"version {version} was published by another writer")
        return new

    def read(self, version: int | None = None) -> DataFrame:
        m = self.manifest(version)
        places = [f"{self.root}/v={v}/bucket={b}" for b, v in sorted(m["buckets"].items())]
        if not places:
            raise FileNotFoundError(f"no published version below {self.root}")
        return self.spark.read.parquet(*places)

    def touched_by(self, docs: DataFrame) -> list[int]:
        """Buckets that hold the documents."""
        return sorted(r[0] for r in docs.select(self.bucket().alias("b")).distinct().collect())
