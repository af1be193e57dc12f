"""Connector: spark.read.format("spatial_layout") opens only files that the pushed bounds meet.

Options to read: path (a published layout), level, readers, first, scale (a level-of-detail prefix).
Filters on x, y, z are taken as file choice; Spark keeps its own exact filter above.

df.write.format("spatial_layout") publishes a layout of rows that are already exchanged and in order
(writer.logical_layout). Options: path, ranks, files (partitions of the grid), attrs (names, comma-joined).
Tasks write aside and return the boxes and counts of their files; the commit moves the files that tasks
named, writes the index from these messages, without reading a row again, and the marker last.

Files are reached through pyarrow's file systems, so paths may be local or on any store that those reach.
"""

from __future__ import annotations

import json
import uuid
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
import pyarrow.compute as pc
import pyarrow.dataset as ds
import pyarrow.fs as pafs
import pyarrow.parquet as pq
from pyspark.sql.datasource import DataSource, DataSourceArrowWriter, DataSourceReader, Filter, GreaterThan, GreaterThanOrEqual, InputPartition, LessThan, LessThanOrEqual, WriterCommitMessage
from pyspark.sql.pandas.types import from_arrow_schema

AXES = ("x", "y", "z")


def opened(path: str):
    return pafs.FileSystem.from_uri(path if "://" in path or path.startswith("file:") else f"file://{path}")


def table(path: str, part: str):
    fs, at = opened(path)
    return ds.dataset(f"{at}/{part}", filesystem=fs, format="parquet", partitioning="hive")


class FilePart(InputPartition):
    def __init__(self, file: str, agg_id: int, quota: int | None):
        self.file, self.agg_id, self.quota = file, agg_id, quota


class LayoutReader(DataSourceReader):
    def __init__(self, options: dict, schema):
        self.options, self.wanted = options, schema
        self.lo, self.hi = {}, {}

    def pushFilters(self, filters: list[Filter]) -> Iterator[Filter]:
        for f in filters:
            name = f.attribute[0] if getattr(f, "attribute", None) else None
            if name in AXES and isinstance(f, (GreaterThan, GreaterThanOrEqual)):
                self.lo[name] = max(f.value, self.lo.get(name, f.value))
            elif name in AXES and isinstance(f, (LessThan, LessThanOrEqual)):
                self.hi[name] = min(f.value, self.hi.get(name, f.value))
            yield f  # choosing files is no exact test

    def partitions(self) -> list[FilePart]:
        path = self.options["path"]
        index = table(path, "index").to_table().to_pylist()
        total = sum(r["n"] for r in index)
        upto = None
        if "level" in self.options:
            step, upto = int(self.options.get("readers", 1)) * int(self.options.get("first", 32)), 0
            for _ in range(int(self.options["level"]) + 1):
                upto, step = min(upto + step, total), step * int(self.options.get("scale", 2))
        chosen = {r["agg_id"]: None if upto is None else upto * r["n"] // max(total, 1) for r in index if all(r[f"lo_{a}"] <= self.hi.get(a, r[f"lo_{a}"]) and r[f"hi_{a}"] >= self.lo.get(a, r[f"hi_{a}"]) for a in AXES)}
        fs, at = opened(path)
        out = []
        for info in fs.get_file_info(pafs.FileSelector(f"{at}/data", recursive=True)):
            if info.path.endswith(".parquet"):
                agg_id = int(info.path.split("agg_id=")[1].split("/")[0])
                if agg_id in chosen and chosen[agg_id] != 0:
                    out.append(FilePart(info.path, agg_id, chosen[agg_id]))
        return out or [FilePart("", -1, 0)]

    def read(self, part: FilePart):
        if not part.file:
            return
        fs, _ = opened(self.options["path"])
        data = ds.dataset(part.file, filesystem=fs, format="parquet")
        test = ds.field("lod_pos") < part.quota if part.quota is not None else None
        names = [f.name for f in self.wanted.fields]
        for batch in data.to_batches(columns=[n for n in names if n != "agg_id"], filter=test):
            columns = [pa.array([part.agg_id] * batch.num_rows, pa.int32()) if n == "agg_id" else batch.column(batch.schema.get_field_index(n)) for n in names]
            yield pa.RecordBatch.from_arrays(columns, names)


@dataclass
class Written(WriterCommitMessage):
    """Files of a task: (partition, path aside, rows, least and largest value of each ranged column)."""

    files: list


class LayoutWriter(DataSourceArrowWriter):
    def __init__(self, options: dict):
        self.path, self.ranks, self.parts = options["path"], int(options["ranks"]), int(options["files"])
        self.ranged = [*AXES, *(a for a in options.get("attrs", "").split(",") if a)]
        self.aside = f"_aside-{uuid.uuid4().hex}"

    def write(self, batches: Iterator[pa.RecordBatch]) -> Written:
        fs, at = opened(self.path)
        open_, out = {}, {}
        for batch in batches:
            ids = batch.column("agg_id")
            rows = batch.drop_columns(["agg_id"])
            for agg_id in pc.unique(ids).to_pylist():
                part = rows.filter(pc.equal(ids, agg_id))
                if agg_id not in open_:
                    folder = f"{at}/{self.aside}/agg_id={agg_id}"
                    fs.create_dir(folder, recursive=True)
                    file = f"{folder}/part-{uuid.uuid4().hex}.parquet"
                    open_[agg_id], out[agg_id] = pq.ParquetWriter(file, rows.schema, filesystem=fs, compression="snappy"), [file, 0, {}]
                open_[agg_id].write_batch(part)
                out[agg_id][1] += part.num_rows
                for c in self.ranged:
                    seen = pc.min_max(part.column(c)).as_py()
                    if seen["min"] is not None:
                        lo, hi = out[agg_id][2].get(c, (seen["min"], seen["max"]))
                        out[agg_id][2][c] = min(lo, seen["min"]), max(hi, seen["max"])
        for w in open_.values():
            w.close()
        return Written([(agg_id, *x) for agg_id, x in out.items()])

    def commit(self, messages: list) -> None:
        fs, at = opened(self.path)
        index: dict[int, dict] = {}
        for agg_id, file, n, ranges in (f for m in messages if m is not None for f in m.files):
            folder = f"{at}/data/agg_id={agg_id}"
            fs.create_dir(folder, recursive=True)
            fs.move(file, f"{folder}/{file.rsplit('/', 1)[1]}")
            row = index.setdefault(agg_id, {"agg_id": agg_id, "n": 0})
            row["n"] += n
            for c, (lo, hi) in ranges.items():
                row[f"lo_{c}"], row[f"hi_{c}"] = min(lo, row.get(f"lo_{c}", lo)), max(hi, row.get(f"hi_{c}", hi))
        for row in index.values():
            row["aggregator_rank"] = row["agg_id"] * self.ranks // self.parts
            row["file_name"] = f"part-{row['aggregator_rank']:06d}.parquet"
        ends = [f"{e}_{c}" for c in self.ranged for e in ("lo", "hi")]
        schema = pa.schema([("agg_id", pa.int32()), *((e, pa.float64()) for e in ends), ("n", pa.int64()), ("aggregator_rank", pa.int32()), ("file_name", pa.string())])
        fs.create_dir(f"{at}/index", recursive=True)
        pq.write_table(pa.Table.from_pylist([index[k] for k in sorted(index)], schema=schema), f"{at}/index/part-0.parquet", filesystem=fs)
        self.clear(fs, at)
        fs.create_dir(f"{at}/published", recursive=True)
        with fs.open_output_stream(f"{at}/published/part-0.txt") as f:
            f.write(json.dumps({"files": self.parts, "ranks": self.ranks}).encode() + b"\n")

    def abort(self, messages: list) -> None:
        self.clear(*opened(self.path))

    def clear(self, fs, at: str) -> None:
        if fs.get_file_info(f"{at}/{self.aside}").type == pafs.FileType.Directory:
            fs.delete_dir(f"{at}/{self.aside}")


class SpatialLayoutSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "spatial_layout"

    def schema(self):
        fs, at = opened(self.options["path"])
        file = next(i.path for i in fs.get_file_info(pafs.FileSelector(f"{at}/data", recursive=True)) if i.path.endswith(".parquet"))
        return from_arrow_schema(ds.dataset(file, filesystem=fs, format="parquet").schema).add("agg_id", "integer")

    def reader(self, schema) -> LayoutReader:
        return LayoutReader(dict(self.options), schema)

    def writer(self, schema, overwrite: bool) -> LayoutWriter:
        if overwrite:
            raise ValueError("a published layout isn't overwritten; append to a new path")
        return LayoutWriter(dict(self.options))


def register(spark) -> None:
    spark.dataSource.register(SpatialLayoutSource)
