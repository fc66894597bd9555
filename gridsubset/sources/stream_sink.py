"""A sink that reads and sends at the same time: every partition is a stream that goes through a bounded queue to a sender thread.

The sender writes Arrow IPC files; each stream reports rows and bytes, and a manifest is published when all have. Files of failed attempts are not in the
manifest. The folder must be one that all executors share.
"""

from __future__ import annotations

import json
import os
import uuid
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceArrowWriter, WriterCommitMessage

from gridsubset.transfer import overlapped


def _local(path: str) -> str:
    return path.removeprefix("file://").removeprefix("file:")


@dataclass
class Sent(WriterCommitMessage):
    stream: int
    file: str
    rows: int
    size: int


class _Writer(DataSourceArrowWriter):
    def __init__(self, path: str, queue: int):
        self.path, self.queue = _local(path), queue

    def write(self, batches: Iterator[pa.RecordBatch]) -> Sent:
        os.makedirs(self.path, exist_ok=True)
        stream = TaskContext.get().partitionId()
        name = f"stream-{stream:05d}-{uuid.uuid4().hex}.arrow"
        held: dict = {"rows": 0, "writer": None}

        def send(b: pa.RecordBatch) -> None:
            if held["writer"] is None:
                held["writer"] = pa.ipc.new_file(os.path.join(self.path, name), b.schema)
            held["writer"].write_batch(b)
            held["rows"] += b.num_rows

        overlapped(batches, send, self.queue)
        if held["writer"] is None:
            return Sent(stream, "", 0, 0)
        held["writer"].close()
        return Sent(stream, name, held["rows"], os.path.getsize(os.path.join(self.path, name)))

    def commit(self, messages: list[Sent | None]) -> None:
        rows = [{"stream": m.stream, "file": m.file, "rows": m.rows, "size": m.size} for m in messages if m and m.file]
        os.makedirs(self.path, exist_ok=True)
        made = os.path.join(self.path, f".manifest-{uuid.uuid4().hex}")
        with open(made, "w") as f:
            f.writelines(json.dumps(r) + "\n" for r in sorted(rows, key=lambda r: r["stream"]))
        os.replace(made, os.path.join(self.path, "manifest.json"))

    def abort(self, messages: list[Sent | None]) -> None:
        for m in messages:
            if m and m.file:
                os.unlink(os.path.join(self.path, m.file))


class GridStream(DataSource):
    """``df.write.format("gridstream").mode("append").option("queue", 4).save(folder)``."""

    @classmethod
    def name(cls) -> str:
        return "gridstream"

    def writer(self, schema, overwrite: bool) -> DataSourceArrowWriter:
        return _Writer(self.options["path"], int(self.options.get("queue", 4)))


def commits(spark: SparkSession, path: str) -> DataFrame:
    """stream, file, rows, size of what was published."""
    return spark.read.schema("stream int, file string, rows long, size long").json(f"{path}/manifest.json")


class _Delivery(DataSourceArrowWriter):
    """One task sends one part of a stream: it takes result bits (part, block_id, bm, lo, hi, choice), reads the slabs of these blocks itself and sends what it read."""

    def __init__(self, options: dict):
        self.o = options

    def _read(self, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Chunks of cells, block by block in position order: runs are sliced at their offsets, or the whole block is loaded and filtered."""
        from pyarrow import dataset as ds

        from gridsubset.index.codec import bits, from_bits, runs_of

        length, names = int(self.o["block_len"]), self.o["columns"].split(",")
        slabs = ds.dataset(_local(self.o["slabs"]), format="parquet")
        for b in batches:
            rows = b.select(["block_id", "bm", "lo", "hi", "choice"]).to_pylist()
            for at in range(0, len(rows), 16):
                some = rows[at : at + 16]
                found = slabs.to_table(columns=["block_id", "cells"], filter=ds.field("block_id").isin([r["block_id"] for r in some]))
                where = {x: i for i, x in enumerate(found.column("block_id").to_pylist())}
                cells = found.column("cells").combine_chunks()
                for r in some:
                    first, i = r["block_id"] * length, where[r["block_id"]]
                    values = cells[i].values
                    on = bits(r["bm"])
                    on = on[(on + first >= r["lo"]) & (on + first <= r["hi"])]
                    if not len(on):
                        continue
                    if r["choice"] == "filter":
                        taken = [values.take(pa.array(on))]
                    else:
                        taken = [values.slice(s, n) for s, n in zip(*runs_of(from_bits(on)), strict=True)]
                    chunk = pa.concat_arrays(taken)
                    yield pa.RecordBatch.from_arrays([chunk.field(c) for c in names], names)

    def write(self, batches: Iterator[pa.RecordBatch]) -> Sent:
        import time

        from gridsubset.transfer import sequential

        path, pace = _local(self.o["path"]), float(self.o.get("bytes_per_second", 0))
        os.makedirs(path, exist_ok=True)
        part = TaskContext.get().partitionId()
        name = f"part-{part:05d}-{uuid.uuid4().hex}.arrow"
        held: dict = {"rows": 0, "writer": None}

        def send(b: pa.RecordBatch) -> None:
            if held["writer"] is None:
                held["writer"] = pa.ipc.new_file(os.path.join(path, name), b.schema)
            held["writer"].write_batch(b)
            held["rows"] += b.num_rows
            if pace:  # an emulated link
                time.sleep(b.nbytes / pace)

        chunks = self._read(batches)
        if self.o.get("overlap", "true") == "true":
            overlapped(chunks, send, int(self.o.get("queue", 4)))
        else:
            sequential(chunks, send)
        if held["writer"] is None:
            return Sent(part, "", 0, 0)
        held["writer"].close()
        return Sent(part, name, held["rows"], os.path.getsize(os.path.join(path, name)))

    def commit(self, messages: list[Sent | None]) -> None:
        _Writer(self.o["path"], 0).commit(messages)

    def abort(self, messages: list[Sent | None]) -> None:
        _Writer(self.o["path"], 0).abort(messages)


class GridDelivery(DataSource):
    """``bits.write.format("griddelivery").mode("append").options(...)``; see ``transfer.deliver``."""

    @classmethod
    def name(cls) -> str:
        return "griddelivery"

    def writer(self, schema, overwrite: bool) -> DataSourceArrowWriter:
        return _Delivery(dict(self.options))


def received(spark: SparkSession, path: str, parts: int, columns: list[str]) -> DataFrame:
    """stream_id, part and the cells that a delivery sent, read back from the files of its manifest."""

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for stream, file in zip(b.column("stream").to_pylist(), b.column("file").to_pylist(), strict=True):
                with pa.OSFile(os.path.join(_local(path), file)) as f:
                    reader = pa.ipc.open_file(f)
                    for i in range(reader.num_record_batches):
                        x = reader.get_batch(i)
                        ids = [pa.array([v] * x.num_rows, pa.int32()) for v in (stream // parts, stream % parts)]
                        yield pa.RecordBatch.from_arrays([*ids, *x.columns], ["stream_id", "part", *columns])

    kinds = ", ".join("pos long" if c == "pos" else f"{c} double" for c in columns)
    return commits(spark, path).repartition(8, "file").mapInArrow(emit, f"stream_id int, part int, {kinds}")
