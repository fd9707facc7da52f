"""SQL surface: ``range_maybe(name, l, r)`` over registered filters, and a source of sorted runs that skips runs."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, Filter, GreaterThanOrEqual, InputPartition, LessThanOrEqual

from ..operators.dsf import Filter as RangeFilter
from ..operators.probe import decided_in_slices

TAKE = ["beg", "end", "n_inner", "alpha", "offset"]


def register(spark: SparkSession, filters: dict[str, RangeFilter]) -> None:
    """The SQL function ``range_maybe(name, l, r)`` -> struct(maybe, reason) over some filters.

    Tables are read by Spark, wherever they are stored, and sent to tasks in slices, of which the driver
    and a task hold one at a time. Rows in order of their ranges open each slice once; for others ``Filter.answer`` is the way.
    """
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")  # the source takes bounds on k
    held = {}
    for name, f in filters.items():
        take = [*TAKE, *[c for c in ("abeg", "aend") if c in f.segments.df.columns]]
        held[name] = (f.segments.sliced(take), f.positions.sliced([]))

    @F.pandas_udf("maybe boolean, reason string")
    def range_maybe(name: pd.Series, lo: pd.Series, hi: pd.Series) -> pd.DataFrame:
        out = pd.DataFrame({"maybe": np.zeros(len(name), bool), "reason": ""})
        for which in name.unique():
            at = np.flatnonzero((name == which).to_numpy())
            maybe, reason = decided_in_slices(*held[which], lo.to_numpy(np.int64)[at], hi.to_numpy(np.int64)[at])
            out.loc[at, "maybe"], out.loc[at, "reason"] = maybe, reason
        return out

    spark.udf.register("range_maybe", range_maybe)
    spark.dataSource.register(SortedRuns)


class SortedRuns(DataSource):
    """``format("sorted_runs")``: option ``path``, a folder of runs on any file system that Arrow
    knows by its URI; bounds on k skip whole runs by the statistics in their footers."""

    @classmethod
    def name(cls) -> str:
        return "sorted_runs"

    def schema(self) -> str:
        return "shard int, k bigint"

    def reader(self, schema) -> DataSourceReader:
        return RunsReader(self.options["path"])


class RunPart(InputPartition):
    def __init__(self, file: str, shard: int) -> None:
        self.file, self.shard = file, shard


def _open(path: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(path) if "://" in path or path.startswith("file:") else (fs.LocalFileSystem(), path)


class RunsReader(DataSourceReader):
    def __init__(self, path: str) -> None:
        self.path, self.low, self.high = path, -(1 << 63), (1 << 63) - 1

    def pushFilters(self, filters: list[Filter]) -> Iterator[Filter]:
        for f in filters:
            if isinstance(f, GreaterThanOrEqual) and f.attribute == ("k",):
                self.low = max(self.low, f.value)
            elif isinstance(f, LessThanOrEqual) and f.attribute == ("k",):
                self.high = min(self.high, f.value)
            yield f  # rows are filtered again

    def partitions(self) -> list[InputPartition]:
        import pyarrow.parquet as pq
        from pyarrow import fs

        store, root = _open(self.path)
        out = []
        for info in store.get_file_info(fs.FileSelector(root, recursive=True)):
            if not info.path.endswith(".parquet") or "shard=" not in info.path:
                continue
            with store.open_input_file(info.path) as f:
                meta = pq.ParquetFile(f).metadata
                at = meta.schema.names.index("k")
                stats = [meta.row_group(g).column(at).statistics for g in range(meta.num_row_groups)]
            if stats and min(s.min for s in stats) <= self.high and max(s.max for s in stats) >= self.low:
                out.append(RunPart(info.path, int(info.path.split("shard=")[1].split("/")[0])))
        return out

    def read(self, partition: RunPart) -> Iterator:
        import pyarrow as pa
        import pyarrow.parquet as pq

        with _open(self.path)[0].open_input_file(partition.file) as f:
            for batch in pq.ParquetFile(f).iter_batches(columns=["k"]):
                yield pa.RecordBatch.from_arrays([pa.array([partition.shard] * len(batch), pa.int32()), batch.column("k")], names=["shard", "k"])
