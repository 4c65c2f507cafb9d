"""Versioned storage: immutable Parquet folders and a manifest that is replaced in one step.

A reader pins a manifest and keeps reading the folders it names; writers add folders and then publish a new manifest,
so neither waits for the other.
"""

from __future__ import annotations

import json
import uuid
from dataclasses import asdict, dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cuberange.operators.flush import flush_prefix
from cuberange.operators.index import DeltaIndex, pack_index
from cuberange.operators.overlay import merge_changes, overlay_scan
from cuberange.operators.prefix import build_prefix, corners, pc_range_sum
from cuberange.operators.walk import add, delta_sum
from cuberange.spec import CubeSpec

#: Blocks of a prefix cube that are named one by one; queries that touch more read all of them.
MOST_BLOCKS = 1000


@dataclass
class Manifest:
    version: int = 0
    epoch: int = 0
    prefix: str = ""
    runs: list[str] = field(default_factory=list)
    #: Batch ids applied so far, in this epoch or before, as closed ranges in ascending order.
    applied: list[list[int]] = field(default_factory=list)

    def holds(self, batch_id: int) -> bool:
        return any(a <= batch_id <= b for a, b in self.applied)

    def with_batch(self, batch_id: int) -> list[list[int]]:
        out: list[list[int]] = []
        for a, b in sorted([*map(list, self.applied), [batch_id, batch_id]]):
            if out and a <= out[-1][1] + 1:
                out[-1][1] = max(out[-1][1], b)
            else:
                out.append([a, b])
        return out


class CubeStore:
    """A cube under a folder of any file system Spark writes to."""

    def __init__(self, spark: SparkSession, root: str, spec: CubeSpec, block: int = 16):
        self.spark, self.root, self.spec, self.block = spark, root.rstrip("/"), spec, block

    def _fs(self, path: str):
        at = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        return at, at.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration())

    def snapshot(self) -> Manifest:
        """The newest manifest: the highest version among those written whole."""
        at, fs = self._fs(f"{self.root}/manifests")
        if not fs.exists(at):
            return Manifest()
        names = [s.getPath().getName() for s in fs.listStatus(at)]
        versions = [int(n.removesuffix(".json")) for n in names if n.endswith(".json") and n[:-5].isdigit()]
        if not versions:
            return Manifest()
        text = "".join(r[0] for r in self.spark.read.text(f"{self.root}/manifests/{max(versions)}.json", wholetext=True).collect())
        return Manifest(**json.loads(text))

    def publish(self, manifest: Manifest) -> Manifest:
        """Writes beside, then renames; a rename that finds the version taken means another writer came first."""
        temp, fs = self._fs(f"{self.root}/manifests/.{uuid.uuid4().hex}")
        out = fs.create(temp)
        out.write(bytearray(json.dumps(asdict(manifest)).encode()))
        out.close()
        final, _ = self._fs(f"{self.root}/manifests/{manifest.version}.json")
        if fs.exists(final) or not fs.rename(temp, final):
            raise RuntimeError(f"version {manifest.version} is taken: read the snapshot again")
        return manifest

    def _write_prefix(self, prefix: DataFrame) -> str:
        name = f"prefix-{uuid.uuid4().hex}"
        blk = F.expr(f"c0 div {self.block}").cast("int")
        (prefix.withColumn("blk", blk).repartition("blk").sortWithinPartitions(*self.spec.coords).write.partitionBy("blk").parquet(f"{self.root}/{name}"))
        return name

    def create(self, cells: DataFrame) -> Manifest:
        return self.publish(Manifest(1, 0, self._write_prefix(build_prefix(cells, self.spec))))

    def append(self, changes: DataFrame, batch_id: int) -> Manifest:
        """Adds a run in a folder of its own, which is never written again.  The manifest keeps the ids of applied batches
        through flushes, so a replayed batch counts once; one that failed before its manifest was out is written anew."""
        now = self.snapshot()
        if now.holds(batch_id):
            return now
        name = f"runs/epoch={now.epoch}/batch_id={batch_id}-{uuid.uuid4().hex}"
        merge_changes(changes, self.spec).write.parquet(f"{self.root}/{name}")
        return self.publish(Manifest(now.version + 1, now.epoch, now.prefix, [*now.runs, name], now.with_batch(batch_id)))

    def prefix(self, pinned: Manifest) -> DataFrame:
        return self.spark.read.parquet(f"{self.root}/{pinned.prefix}").select(*self.spec.coords, "ps")

    def prefix_for(self, queries: DataFrame, pinned: Manifest) -> DataFrame:
        """The blocks of the prefix cube that the corners of `queries` lie in; the others' files are not read."""
        whole = self.spark.read.parquet(f"{self.root}/{pinned.prefix}")
        wanted = [r[0] for r in corners(queries, self.spec).select(F.expr(f"c0 div {self.block}").cast("int")).distinct().limit(MOST_BLOCKS + 1).collect()]
        if len(wanted) <= MOST_BLOCKS:
            whole = whole.where(F.col("blk").isin(wanted))
        return whole.select(*self.spec.coords, "ps")

    def overlay(self, pinned: Manifest) -> DataFrame:
        fields = ", ".join(f"{c} int" for c in self.spec.coords)
        if not pinned.runs:
            return self.spark.createDataFrame([], f"{fields}, delta long, n_upd long")
        return merge_changes(self.spark.read.parquet(*[f"{self.root}/{r}" for r in pinned.runs]).select(*self.spec.coords, "delta"), self.spec)

    def index(self, pinned: Manifest, cap: int = 9) -> DeltaIndex:
        return pack_index(self.overlay(pinned), self.spec, cap)

    def range_sum(self, queries: DataFrame, pinned: Manifest, indexed: bool = True) -> DataFrame:
        part = delta_sum(queries, self.index(pinned)) if indexed else overlay_scan(queries, self.overlay(pinned), self.spec)
        return add(queries, pc_range_sum(queries, self.prefix_for(queries, pinned), self.spec), part)

    def flush(self) -> Manifest:
        """Folds the overlay into a new prefix cube.  Pinned readers keep the old one; runs appended meanwhile make the
        publication fail, and the flush is tried anew."""
        now = self.snapshot()
        name = self._write_prefix(flush_prefix(self.prefix(now), self.overlay(now), self.spec))
        return self.publish(Manifest(now.version + 1, now.epoch + 1, name, [], now.applied))


def write_bucketed(overlay: DataFrame, spec: CubeSpec, table: str, buckets: int = 8) -> None:
    """Overlay as a table bucketed on position: joins on position then need no shuffle of it."""
    overlay.write.bucketBy(buckets, *spec.coords).sortBy(*spec.coords).mode("overwrite").saveAsTable(table)
