"""Versioned tables on a shared file system.

One manifest names the files of every table at one version; a commit writes new
files first and the next manifest last, by one rename.  So all right sides of a
transaction are planned from one snapshot, readers of an older version keep their
files, and a lost driver leaves the last version whole.

A table is a list of segments of counted rows.  Base tables and logs grow by signed
segments (a transaction writes its change once); a table with drop segments is summed
when a bag is needed and folded by ``compact``.  View tables are laid out by bucket
``__b`` and rewritten only in the buckets a change touches.
"""

from __future__ import annotations

import json
import uuid
from collections.abc import Iterable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructType

from deferview.operators import bag

BUCKET = "__b"
BUCKET_ROWS, MOST_BUCKETS = 1 << 20, 1 << 14


@dataclass
class Segment:
    path: str
    rows: int
    signed: bool
    seq: int
    buckets: list[int] | None = None


@dataclass
class Snapshot:
    """What is committed at one version."""

    version: int = 0
    schemas: dict[str, str] = field(default_factory=dict)
    tables: dict[str, list[Segment]] = field(default_factory=dict)
    state: dict[str, dict] = field(default_factory=dict)

    def to_json(self) -> str:
        return json.dumps({"version": self.version, "schemas": self.schemas, "tables": {k: [s.__dict__ for s in v] for k, v in self.tables.items()}, "state": self.state})

    @staticmethod
    def from_json(text: str) -> Snapshot:
        d = json.loads(text)
        return Snapshot(d["version"], d["schemas"], {k: [Segment(**s) for s in v] for k, v in d["tables"].items()}, d["state"])


class Store:
    """Segments and manifests below a root folder that driver and executors share."""

    def __init__(self, spark: SparkSession, root: str, buckets: int | None = None) -> None:
        self.spark, self.root, self.buckets = spark, root.rstrip("/"), buckets
        self.pins: set[int] = set()

    # files, by the Hadoop file system so that any shared store will do

    def _fs(self) -> tuple[object, object]:
        path = self.spark._jvm.org.apache.hadoop.fs.Path
        return path(self.root).getFileSystem(self.spark._jsc.hadoopConfiguration()), path

    def _write_text(self, name: str, text: str) -> None:
        fs, path = self._fs()
        part = path(f"{self.root}/.{name}.{uuid.uuid4().hex}")
        out = fs.create(part, True)
        out.write(bytearray(text.encode()))
        out.close()
        if not fs.rename(part, path(f"{self.root}/{name}")):
            fs.delete(part, False)
            raise RuntimeError(f"{name} exists: another writer has committed this version")

    def _read_text(self, name: str) -> str:
        fs, path = self._fs()
        stream = fs.open(path(f"{self.root}/{name}"))
        try:
            return bytes(self.spark._jvm.org.apache.commons.io.IOUtils.toByteArray(stream)).decode()
        finally:
            stream.close()

    def versions(self) -> list[int]:
        fs, path = self._fs()
        found = fs.globStatus(path(f"{self.root}/manifest-*.json"))
        return sorted(int(f.getPath().getName()[9:-5]) for f in found or ())

    def current(self, version: int | None = None) -> Snapshot:
        if version is None:
            have = self.versions()
            if not have:
                return Snapshot()
            version = have[-1]
        return Snapshot.from_json(self._read_text(f"manifest-{version:012d}.json"))

    def commit(self, snap: Snapshot) -> Snapshot:
        """The only exclusive moment: one small file appears under its final name."""
        new = Snapshot(snap.version + 1, snap.schemas, snap.tables, snap.state)
        self._write_text(f"manifest-{new.version:012d}.json", new.to_json())
        return new

    # segments

    def write(self, name: str, rows: DataFrame, seq: int = 0, signed: bool = False) -> Segment:
        """A segment of counted rows; it belongs to no version until a commit names it."""
        path = f"{self.root}/data/{name}/{uuid.uuid4().hex}"
        bag.counted(rows).write.parquet(path)
        n = self.spark.read.parquet(path).count()  # of the files' footers; the rows are not computed again
        return Segment(path, n, signed, seq)

    def buckets_for(self, rows: int) -> int:
        """Buckets of a view of so many rows: as given, or of about BUCKET_ROWS each."""
        return self.buckets or max(4, min(MOST_BUCKETS, 1 << (rows // BUCKET_ROWS).bit_length()))

    def write_buckets(self, name: str, rows: DataFrame, buckets: int, seq: int = 0) -> list[Segment]:
        """Merged counted rows, one segment for each bucket that has any."""
        path = f"{self.root}/data/{name}/{uuid.uuid4().hex}"
        with_bucket(rows, buckets).write.partitionBy(BUCKET).parquet(path)
        schema = StructType([*bag.counted(rows).schema.fields, *with_bucket(rows, buckets).schema.fields[-1:]])
        got = self.spark.read.schema(schema).parquet(path).groupBy(BUCKET).agg(F.count(F.lit(1)).alias("n")).collect()
        return [Segment(f"{path}/{BUCKET}={b}", n, False, seq, [b]) for b, n in got]

    def read_segments(self, schema: str, segments: Iterable[Segment]) -> DataFrame:
        fields = StructType.fromDDL(schema).add(bag.N, LongType())
        paths = [s.path for s in segments if s.rows]
        return self.spark.read.schema(fields).parquet(*paths) if paths else self.spark.createDataFrame([], fields)

    def read(self, snap: Snapshot, name: str, merged: bool = True) -> DataFrame:
        """Counted rows of a table; ``merged`` sums them if the table has drop segments."""
        segs = snap.tables.get(name, [])
        rows = self.read_segments(snap.schemas[name], segs)
        return bag.consolidate(rows) if merged and any(s.signed for s in segs) else rows

    def compact(self, snap: Snapshot, name: str) -> Snapshot:
        """Fold the segments of a table into one."""
        seg = self.write(name, bag.consolidate(self.read(snap, name, merged=False)))
        return self.commit(Snapshot(snap.version, snap.schemas, {**snap.tables, name: [seg]}, snap.state))

    def folded(self, snap: Snapshot, name: str, most: int) -> list[Segment]:
        """At most ``most`` segments of a table, the small ones folded.

        Segments of a size class (powers of four rows) are folded together once there
        are several, so a row is written again only as often as its segment's class
        rises, and the large first segment only when the changes have grown as large.
        """
        segs = snap.tables[name]
        if len(segs) <= most:
            return segs
        small = sorted(segs, key=lambda s: s.rows)
        k = most // 2
        total = sum(s.rows for s in small[:k])
        while k < len(small) and small[k].rows <= 4 * total:
            total += small[k].rows
            k += 1
        fold, keep = small[:k], small[k:]
        rows = bag.consolidate(self.read_segments(snap.schemas[name], fold))
        seg = self.write(name, rows, max(s.seq for s in fold), any(s.signed for s in fold))
        return sorted([*keep, seg], key=lambda s: s.seq)

    def remove(self, segments: list[Segment]) -> None:
        """Delete segments that no version names."""
        fs, path = self._fs()
        for s in segments:
            fs.delete(path(s.path), True)

    def vacuum(self, keep: int = 1) -> int:
        """Delete segments that no kept or pinned version names; how many were deleted."""
        have = self.versions()
        keepers = set(have[-keep:]) | (self.pins & set(have))
        snaps = {v: self.current(v) for v in have}
        held = {s.path for v in keepers for segs in snaps[v].tables.values() for s in segs}
        fs, path = self._fs()
        gone = {s.path for v in have if v not in keepers for segs in snaps[v].tables.values() for s in segs} - held
        for p in gone:
            fs.delete(path(p), True)
        for v in have:
            if v not in keepers:
                fs.delete(path(f"{self.root}/manifest-{v:012d}.json"), False)
        return len(gone)


def with_bucket(rows: DataFrame, buckets: int) -> DataFrame:
    """The bucket of a tuple; for layout only, never for identity."""
    cols = [F.col(f"`{c}`") for c in bag.columns(rows)]
    return bag.counted(rows).withColumn(BUCKET, F.pmod(F.xxhash64(*cols) if cols else F.lit(0), F.lit(buckets)).cast("int"))
