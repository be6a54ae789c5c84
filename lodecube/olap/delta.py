"""Main and delta files: fast writes, reads that merge both, and a merge in the background that readers don't notice."""

from __future__ import annotations

import uuid
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.workspace import new_path

POINTER = "main int, latest int, base string, writes array<string>, epochs map<string,bigint>"


@dataclass
class State:
    """What a pointer names: the main files and the writes since, oldest first, and the last epoch taken of each stream."""

    main: int
    latest: int
    base: str
    writes: list[str] = field(default_factory=list)
    epochs: dict[str, int] = field(default_factory=dict)


@dataclass
class DeltaTable:
    """Versioned directories under one root.

    ``main-*`` holds rows, ``write-*`` the changes of one attempt (``_op`` upsert or delete, ``_version``). A pointer names
    the main directory and the attempts that succeeded, so what a failed writer left behind is never read, and a reader
    that has started keeps the files it started with. One writer at a time.
    """

    spark: SparkSession
    root: str
    key: str

    @classmethod
    def create(cls, df: DataFrame, key: str, root: str | None = None) -> DeltaTable:
        t = cls(df.sparkSession, root or new_path(df.sparkSession, "delta-table"), key)
        base = t._fresh("main")
        df.write.parquet(f"{t.root}/{base}")
        t._point(State(0, 0, base))
        return t

    @staticmethod
    def _fresh(kind: str) -> str:
        return f"{kind}-{uuid.uuid4().hex}"

    def _point(self, s: State) -> None:
        """A new pointer directory holds no file until it is complete; the newest by content wins, older ones go but for one."""
        row = [(s.main, s.latest, s.base, s.writes, s.epochs)]
        self.spark.createDataFrame(row, POINTER).coalesce(1).write.parquet(f"{self.root}/pointer-{s.main:09d}-{s.latest:09d}-{uuid.uuid4().hex}")
        path = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(self.root)
        fs = path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration())
        for old in sorted(str(f.getPath().toString()) for f in fs.listStatus(path) if f.getPath().getName().startswith("pointer-"))[:-2]:
            fs.delete(self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(old), True)

    def _pointer(self) -> State:
        row = self.spark.read.schema(POINTER).parquet(f"{self.root}/pointer-*").agg(F.max_by(F.struct("*"), F.struct("main", "latest")).alias("p")).first()["p"]
        return State(row["main"], row["latest"], row["base"], list(row["writes"]), dict(row["epochs"]))

    def _write(self, df: DataFrame, op: str, stream: str | None = None, epoch: int = 0) -> None:
        s = self._pointer()
        if stream is not None and epoch <= s.epochs.get(stream, -1):
            return  # this batch was taken before
        name = self._fresh("write")
        df.withColumn("_op", F.lit(op)).withColumn("_version", F.lit(s.latest + 1)).write.parquet(f"{self.root}/{name}")
        epochs = s.epochs if stream is None else {**s.epochs, stream: epoch}
        self._point(State(s.main, s.latest + 1, s.base, [*s.writes, name], epochs))

    def upsert(self, df: DataFrame, stream: str | None = None, epoch: int = 0) -> None:
        """New and changed rows. Of rows with one key in one write the one with the largest hash of its columns counts.

        A stream names itself and the epoch of its batch; a batch that comes again changes nothing.
        """
        self._write(df, "upsert", stream, epoch)

    append = upsert

    def delete(self, keys: DataFrame) -> None:
        schema = self.spark.read.parquet(f"{self.root}/{self._pointer().base}").schema
        self._write(keys.select(*[F.col(f.name) if f.name == self.key else F.lit(None).cast(f.dataType).alias(f.name) for f in schema]), "delete")

    def _delta(self, s: State) -> DataFrame:
        return self.spark.read.parquet(*[f"{self.root}/{w}" for w in s.writes])

    def _parts(self, s: State) -> tuple[DataFrame, DataFrame | None]:
        base = self.spark.read.parquet(f"{self.root}/{s.base}")
        if not s.writes:
            return base, None
        delta = self._delta(s)
        names = [c for c in delta.columns if c not in (self.key, "_version")]
        newest = delta.groupBy(self.key).agg(F.max_by(F.struct(*names), F.struct("_version", F.xxhash64(*names))).alias("row"))
        return base, newest.select(self.key, "row.*")

    def read(self) -> DataFrame:
        """Rows of main without changed keys, and the newest version of those, deletions left out."""
        base, newest = self._parts(self._pointer())
        if newest is None:
            return base
        kept = base.join(newest.select(self.key), self.key, "left_anti")
        return kept.select(base.columns).unionByName(newest.filter("_op = 'upsert'").select(base.columns))

    def compact(self) -> None:
        """Write the merged rows as a new main directory, then move the pointer; older files stay for their readers."""
        s, base = self._pointer(), self._fresh("main")
        self.read().write.parquet(f"{self.root}/{base}")
        self._point(State(s.latest, s.latest, base, [], s.epochs))

    def freshness(self) -> DataFrame:
        """(main_version, latest_version, main_rows, delta_rows, delta_fraction)."""
        s = self._pointer()
        rows = self.spark.read.parquet(f"{self.root}/{s.base}").count()
        changed = self._delta(s).count() if s.writes else 0
        return self.spark.createDataFrame([(s.main, s.latest, rows, changed, changed / max(1, rows + changed))], "main_version int, latest_version int, main_rows bigint, delta_rows bigint, delta_fraction double")
