"""Shards by size-tiered compaction.

Arrivals are appended as small immutable files, as many as tasks wrote them. Compaction takes runs of similar size
(equal tier: the power of the fan-in that its bytes amount to) and merges them until their files have the target size.
What a store holds is said by its manifest alone: a numbered JSON file that lists the live shards. A writer claims the
next number by creating a file that must not exist yet, which file systems do atomically, and then renames its draft to
that number; one that finds it taken reads the new version and tries again on top of it, and a merge fails if its inputs
are no longer live. A reader sees all of a version or nothing of it. Files are never changed, and merged ones are removed
only by `vacuum`, which leaves alone what a writer has announced and not committed yet; announcements and claims of
writers that died lapse after `GRACE_MS`.

Every row has a place: its shard and its position there. Defined cases: rows are kept as they are, whatever their
columns hold; an append without rows commits a version without new shards; reading an empty store gives an empty table.
"""

from __future__ import annotations

import json
import time
import uuid
from collections import defaultdict
from dataclasses import asdict, dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from treecast.llm import common

#: Bytes of a full shard, and how many runs of one tier are merged.
TARGET, FAN_IN = 256_000_000, 4
#: Groups that are merged by one job and one commit.
GROUPS = 64
#: Milliseconds after which a writer that did not commit counts as dead, and how often a commit is tried.
GRACE_MS, TRIES = 86_400_000, 20
#: A row's shard by name.
FILE = "concat_ws('/', slice(split(_metadata.file_path, '/'), -2, 2))"


@dataclass(frozen=True)
class Shard:
    name: str
    n_bytes: int
    n_rows: int


class Store:
    """A folder of shards in any file system that Spark reaches."""

    def __init__(self, spark: SparkSession, path: str, target: int = TARGET, fan_in: int = FAN_IN) -> None:
        self.spark, self.path, self.target, self.fan_in = spark, path, target, fan_in
        self.files, self.root = common.filesystem(spark, path)
        self.jvm = spark.sparkContext._jvm

    def _at(self, *parts: str):
        return self.jvm.org.apache.hadoop.fs.Path("/".join([self.path, *parts]))

    def version(self) -> int:
        """The latest committed version; 0 for a new store."""
        at = self._at("manifest")
        if not self.files.exists(at):
            return 0
        names = [s.getPath().getName() for s in self.files.listStatus(at)]
        return max((int(n[1:-5]) for n in names if n.startswith("v") and n.endswith(".json")), default=0)

    def manifest(self, version: int | None = None) -> dict:
        version = self.version() if version is None else version
        if not version:
            return {"version": 0, "schema": None, "shards": []}
        stream = self.files.open(self._at("manifest", f"v{version:08d}.json"))
        try:
            return json.loads(self.jvm.org.apache.commons.io.IOUtils.toString(stream, "UTF-8"))
        finally:
            stream.close()

    def _age(self, at) -> int:
        return self.jvm.java.lang.System.currentTimeMillis() - self.files.getFileStatus(at).getModificationTime()

    def _claim(self, version: int) -> bool:
        """Take a version's number; False if another writer holds it."""
        at = self._at("claims", f"v{version:08d}")
        if self.files.exists(at) and not self.files.exists(self._at("manifest", f"v{version:08d}.json")) and self._age(at) > GRACE_MS:
            self.files.delete(at, False)
        try:
            self.files.create(at, False).close()
        except Exception as e:  # Java's exception for a file that exists differs between file systems
            if not self.files.exists(at):
                raise e
            return False
        return True

    def _commit(self, was: dict, shards: list[Shard], schema: T.StructType, note: str) -> int:
        """Write the next manifest beside, then take its number; fails if another writer has taken it."""
        version = was["version"] + 1
        draft, final = self._at("manifest", f"draft-{uuid.uuid4().hex}"), self._at("manifest", f"v{version:08d}.json")
        body = {"version": version, "note": note, "schema": json.loads(schema.json()), "shards": [asdict(s) for s in shards]}
        out = self.files.create(draft, False)
        try:
            out.write(bytearray(json.dumps(body).encode()))
        finally:
            out.close()
        if not self._claim(version) or self.files.exists(final) or not self.files.rename(draft, final):
            self.files.delete(draft, False)
            raise RuntimeError(f"version {version} was committed by another writer")
        return version

    def _commit_upon(self, new: list[Shard], gone: set[str], schema: T.StructType, note: str) -> int:
        """Commit new shards in place of others upon the latest version, whichever that is by then."""
        for left in reversed(range(TRIES)):
            was = self.manifest()
            live = self._live(was)
            if not gone <= {s.name for s in live}:
                raise RuntimeError("another writer has merged the same shards")
            try:
                version = self._commit(was, [*(s for s in live if s.name not in gone), *new], schema, note)
            except RuntimeError:
                if not left:
                    raise
                time.sleep(0.05 * (TRIES - left))
                continue
            for batch in {s.name.split("/")[0] for s in new}:
                self.files.delete(self._at("pending", batch), False)
            return version
        raise RuntimeError("no try was made")

    def _write(self, df: DataFrame) -> list[Shard]:
        """New files of df's rows, one for each task that has rows; announced, and committed by nobody yet."""
        batch = uuid.uuid4().hex
        self.files.create(self._at("pending", batch), False).close()
        df.write.parquet(f"{self.path}/data/{batch}")
        found = self.spark.read.schema(df.schema).parquet(f"{self.path}/data/{batch}")
        counts = {r["f"].rsplit("/", 1)[-1]: r["n"] for r in found.groupBy(F.input_file_name().alias("f")).agg(F.count("*").alias("n")).collect()}
        sizes = {s.getPath().getName(): s.getLen() for s in self.files.listStatus(self._at("data", batch))}
        return [Shard(f"{batch}/{name}", sizes[name], n) for name, n in sorted(counts.items())]

    def append(self, df: DataFrame) -> int:
        return self._commit_upon(self._write(df), set(), df.schema, "append")

    @staticmethod
    def _live(manifest: dict) -> list[Shard]:
        return [Shard(**s) for s in manifest["shards"]]

    def tier(self, n_bytes: int) -> int:
        tier, room = 0, self.target
        while n_bytes < room / self.fan_in and room > 1:
            tier, room = tier + 1, room / self.fan_in
        return tier

    def plan(self, shards: list[Shard], all_of_them: bool = False) -> list[list[Shard]]:
        """Groups of shards to merge: fan_in or more of one tier, less than full. all_of_them: whatever isn't full."""
        tiers: dict[int, list[Shard]] = defaultdict(list)
        for s in sorted(shards, key=lambda s: s.name):
            if s.n_bytes < self.target // 2:
                tiers[0 if all_of_them else self.tier(s.n_bytes)].append(s)
        groups = []
        for _, own in sorted(tiers.items()):
            run: list[Shard] = []
            for s in own:
                run.append(s)
                if sum(x.n_bytes for x in run) >= self.target or not all_of_them and len(run) == self.fan_in:
                    groups.append(run)
                    run = []
            if all_of_them and len(run) > 1 and len(groups) == 0:
                groups.append(run)
        return groups

    def compact(self, all_of_them: bool = False) -> int:
        """Merge until no tier has a group left; a turn is one job over some groups and one commit."""
        while groups := self.plan(self._live(was := self.manifest()), all_of_them):
            groups = groups[:GROUPS]
            merged = {s.name for g in groups for s in g}
            # A group is read by one task and becomes one file of about the target size; nothing is shuffled.
            parts = [self._rows(g, was).coalesce(1) for g in groups]
            dealt = parts[0]
            for p in parts[1:]:
                dealt = dealt.union(p)
            self._commit_upon(self._write(dealt), merged, dealt.schema, "compact")
        return self.version()

    def _rows(self, shards: list[Shard], manifest: dict) -> DataFrame:
        schema = T.StructType.fromJson(manifest["schema"])
        if not shards:
            return self.spark.createDataFrame([], schema)
        return self.spark.read.schema(schema).parquet(*(f"{self.path}/data/{s.name}" for s in shards))

    def read(self, version: int | None = None, places: bool = False) -> DataFrame:
        """The rows of a version, with columns shard and position if asked for."""
        manifest = self.manifest(version)
        if manifest["schema"] is None:
            raise ValueError("the store has no version yet")
        rows = self._rows(self._live(manifest), manifest)
        if not places or not manifest["shards"]:
            return rows.withColumns({"shard": F.lit("").cast("string"), "position": F.lit(0).cast("long")}) if places else rows
        return rows.select("*", F.expr(FILE).alias("shard"), F.col("_metadata.row_index").alias("position"))

    def vacuum(self, keep: int = 1) -> int:
        """Remove files that none of the latest versions lists, except those of writers that may yet commit; returns how
        many."""
        # What is announced is looked up before the manifest: a writer in between has committed, or is in the list.
        at = self._at("pending")
        announced = {s.getPath().getName() for s in self.files.listStatus(at) if self._age(s.getPath()) <= GRACE_MS} if self.files.exists(at) else set()
        latest = self.version()
        live = {s["name"] for v in range(max(1, latest - keep + 1), latest + 1) for s in self.manifest(v)["shards"]}
        gone = 0
        for folder in self.files.listStatus(self._at("data")) if latest else []:
            batch = folder.getPath().getName()
            if batch in announced:
                continue
            names = [f.getPath().getName() for f in self.files.listStatus(folder.getPath()) if f.getPath().getName().endswith(".parquet")]
            dead = [n for n in names if f"{batch}/{n}" not in live]
            for n in dead:
                self.files.delete(self._at("data", batch, n), False)
            if len(dead) == len(names):
                self.files.delete(folder.getPath(), True)
            gone += len(dead)
        return gone
