"""Leaves as Parquet folders, with a directory of their boxes for each epoch.

data/epoch=E/leaf=L holds the objects of a leaf that epoch E wrote; directory/epoch=E lists the leaves that E brought and
those that it took away, so a crack writes what it changed and not the whole directory. An epoch exists once its directory
folder is complete (Spark's success mark), so readers see whole epochs, a failed crack leaves no trace but files that no
directory names (the next one overwrites them), and old epochs stay readable.
"""

from __future__ import annotations

import math
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from boxcrack.sources.datasets import AXES

LEAF = T.StructType(
    [
        T.StructField("leaf", T.LongType()),
        T.StructField("epoch", T.LongType()),
        T.StructField("n", T.LongType()),
        T.StructField("regular", T.BooleanType()),
        T.StructField("tight", T.BooleanType()),
        T.StructField("lo", T.ArrayType(T.DoubleType())),
        T.StructField("hi", T.ArrayType(T.DoubleType())),
    ]
)
#: A delta of the directory: a leaf that the epoch brought, or (gone) the number of one that it took away.
DELTA = T.StructType([*LEAF.fields, T.StructField("gone", T.BooleanType())])
#: Objects of a file, about; a leaf with more is dealt to several by a hash of the ids.
FILE_ROWS = 4_000_000


def scratch(spark: SparkSession, name: str) -> str:
    """A new folder path beside the cluster's shared checkpoints; a temporary one where none is set and all is on this machine."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        base = tempfile.mkdtemp(prefix="boxcrack-")
    return f"{base.rstrip('/')}/{name}-{uuid.uuid4().hex}"


class LeafStore:
    def __init__(self, spark: SparkSession, path: str, d: int):
        self.spark, self.path, self.d = spark, path.rstrip("/"), d
        self.columns = ["oid", *[f"{c}{e}" for c in AXES[:d] for e in (0, 1)]]
        self.schema = T.StructType([T.StructField("oid", T.LongType()), *[T.StructField(c, T.DoubleType()) for c in self.columns[1:]]])

    def _folder(self, leaf: dict) -> str:
        return f"{self.path}/data/epoch={leaf['epoch']}/leaf={leaf['leaf']}"

    def write(self, rows: DataFrame, epoch: int, sizes: dict[int, int]) -> None:
        """Objects with a column leaf, one folder a leaf; sizes: objects of each leaf, by which large ones get several files."""
        files = {k: math.ceil(n / FILE_ROWS) for k, n in sizes.items()}
        large = [(k, f) for k, f in files.items() if f > 1]
        salt = F.lit(0)
        if large:  # a row for each leaf of several files
            rows = rows.join(F.broadcast(self.spark.createDataFrame(large, "leaf bigint, files int")), "leaf", "left")
            salt = F.pmod(F.xxhash64("oid"), F.coalesce("files", F.lit(1)))
        tasks = max(math.ceil(sum(sizes.values()) / FILE_ROWS), min(sum(files.values()), int(self.spark.conf.get("spark.sql.shuffle.partitions"))), 1)
        dealt = rows.select("leaf", *self.columns, salt.alias("salt")).repartition(tasks, "leaf", "salt").sortWithinPartitions("leaf", "x0")
        dealt.drop("salt").write.mode("overwrite").partitionBy("leaf").parquet(f"{self.path}/data/epoch={epoch}")

    def read(self, leaves: list[dict]) -> DataFrame:
        """The objects of these leaves, with their leaf; only their folders are listed."""
        parts = [
            self.spark.read.schema(T.StructType([*self.schema.fields, T.StructField("leaf", T.LongType())]))
            .option("basePath", f"{self.path}/data/epoch={e}").parquet(*[self._folder(x) for x in leaves if x["epoch"] == e])
            for e in sorted({x["epoch"] for x in leaves})
        ]
        out = parts[0]
        for p in parts[1:]:
            out = out.unionByName(p)
        return out

    def commit(self, brought: list[dict], epoch: int, gone: list[int] = ()) -> None:
        rows = [(x["leaf"], x["epoch"], x["n"], x["regular"], x["tight"], list(x["lo"]), list(x["hi"]), False) for x in brought]
        rows += [(k, None, None, None, None, None, None, True) for k in gone]
        self.spark.createDataFrame(rows, DELTA).coalesce(1).write.mode("overwrite").parquet(f"{self.path}/directory/epoch={epoch}")

    def _fs(self):
        jvm, conf = self.spark.sparkContext._jvm, self.spark.sparkContext._jsc.hadoopConfiguration()
        top = jvm.org.apache.hadoop.fs.Path(f"{self.path}/directory")
        return top.getFileSystem(conf), top, jvm

    def epochs(self) -> list[int]:
        """Epochs that were committed."""
        fs, top, jvm = self._fs()
        if not fs.exists(top):
            return []
        found = [s.getPath() for s in fs.listStatus(top)]
        return sorted(int(p.getName().partition("=")[2]) for p in found if fs.exists(jvm.org.apache.hadoop.fs.Path(p, "_SUCCESS")))

    def directory(self, epoch: int | None = None) -> DataFrame:
        """The leaves as of an epoch, the latest by default: what epochs brought, without what any took away."""
        known = self.epochs()
        at = max(known) if epoch is None else epoch
        deltas = self.spark.read.schema(DELTA).parquet(*[f"{self.path}/directory/epoch={e}" for e in known if e <= at])
        return deltas.where("not gone").drop("gone").join(deltas.where("gone").select("leaf"), "leaf", "left_anti").select(*LEAF.names)

    def drop(self) -> None:
        fs, top, _ = self._fs()
        fs.delete(top.getParent(), True)
