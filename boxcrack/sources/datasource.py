"""spark.read.format("boxcrack"): a leaf store as a source whose filters prune leaves before any task is planned.

Comparisons of the bounds with literals (x0 <= h, x1 >= l, ...) are matched against the leaf boxes of the directory;
only folders of leaves that may hold such objects become input partitions. Rows are filtered again by Spark. Files are
read through Arrow's file systems, so paths are local or of a store that Arrow knows; the plain Parquet path of
LeafStore.read works with every store of Spark. Needs spark.sql.python.filterPushdown.enabled.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow.dataset as ds
from pyarrow import fs
from pyspark.sql.datasource import (
    DataSource, DataSourceReader, Filter, GreaterThan, GreaterThanOrEqual, InputPartition, LessThan, LessThanOrEqual,
)

from boxcrack.sources.datasets import AXES


class Leaf(InputPartition):
    def __init__(self, path: str):
        self.path = path


def _open(path: str):
    return fs.FileSystem.from_uri(path) if "://" in path or path.startswith("file:") else (fs.LocalFileSystem(), path)


class LeafReader(DataSourceReader):
    def __init__(self, schema, options):
        self.names = [f.name for f in schema.fields]
        self.path = options["path"].rstrip("/")
        self.d = int(options.get("d", "2"))
        self.at = options.get("epoch")
        self.low: dict[str, float] = {}
        self.high: dict[str, float] = {}

    def pushFilters(self, filters: list[Filter]) -> Iterator[Filter]:
        for f in filters:
            if isinstance(f, (LessThanOrEqual, LessThan)) and len(f.attribute) == 1:
                c = f.attribute[0]
                self.high[c] = min(f.value, self.high.get(c, f.value))
            elif isinstance(f, (GreaterThanOrEqual, GreaterThan)) and len(f.attribute) == 1:
                c = f.attribute[0]
                self.low[c] = max(f.value, self.low.get(c, f.value))
            yield f  # leaves are pruned, rows are for Spark to test

    def partitions(self) -> list[Leaf]:
        store, top = _open(self.path)
        found = store.get_file_info(fs.FileSelector(f"{top}/directory"))
        done = {int(x.base_name.partition("=")[2]): x.path for x in found if store.get_file_info(f"{x.path}/_SUCCESS").type == fs.FileType.File}
        at = max(done) if self.at is None else int(self.at)
        deltas = [r for e, path in sorted(done.items()) if e <= at for r in ds.dataset(path, filesystem=store, format="parquet").to_table().to_pylist()]
        gone = {r["leaf"] for r in deltas if r["gone"]}
        rows = [r for r in deltas if not r["gone"] and r["leaf"] not in gone]
        out = []
        for r in rows:
            # An object's lower corner is not below the leaf's, its upper corner not above.
            ok = all(r["lo"][i] <= self.high.get(f"{c}{e}", float("inf")) and r["hi"][i] >= self.low.get(f"{c}{e}", float("-inf")) for i, c in enumerate(AXES[: self.d]) for e in (0, 1))
            if ok:
                out.append(Leaf(f"{self.path}/data/epoch={r['epoch']}/leaf={r['leaf']}"))
        return out

    def read(self, partition: Leaf):
        store, top = _open(partition.path)
        yield from ds.dataset(top, filesystem=store, format="parquet").to_batches(columns=self.names)


class BoxSource(DataSource):
    """Options: path of the store, d (axes, 2 by default), epoch (the latest by default)."""

    @classmethod
    def name(cls) -> str:
        return "boxcrack"

    def schema(self) -> str:
        d = int(self.options.get("d", "2"))
        return "oid bigint, " + ", ".join(f"{c}{e} double" for c in AXES[:d] for e in (0, 1))

    def reader(self, schema) -> LeafReader:
        return LeafReader(schema, self.options)
