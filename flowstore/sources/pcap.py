"""Classic capture files as a Spark data source: batch and stream reader, writer.  Ethernet, IPv4, TCP.

``spark.dataSource.register(PcapSource)``; then ``spark.read.format("pcap").load(folder)`` and
``df.write.format("pcap").mode("append").save(folder)``.  A file is a partition; records are streamed from it.
Paths are those of a file system that executors can open.
"""

from __future__ import annotations

import datetime as dt
import os
import struct
import sys
import uuid
from collections.abc import Iterator

from pyspark import cloudpickle
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceWriter, InputPartition, SimpleDataSourceStreamReader, WriterCommitMessage

#: the source travels with the query, so that workers need no package
cloudpickle.register_pickle_by_value(sys.modules[__name__])

SCHEMA = "ts timestamp_ntz, src_ip long, src_port int, dst_ip long, dst_port int, flags int, seq long, payload_len int, wire_len int, payload binary"
MAGIC = 0xA1B2C3D4
EPOCH = dt.datetime(1970, 1, 1)
ETHERNET, IP, TCP = "!6s6sH", "!BBHHHBBHII", "!HHIIBBHHH"


def records(path: str) -> Iterator[tuple]:
    with open(path, "rb") as f:
        head = f.read(24)
        if len(head) < 24:
            return
        order = "<" if struct.unpack("<I", head[:4])[0] in (MAGIC, 0xA1B23C4D) else ">"
        nanos = struct.unpack(order + "I", head[:4])[0] == 0xA1B23C4D
        item = order + "IIII"
        while len(raw := f.read(16)) == 16:
            sec, frac, size, length = struct.unpack(item, raw)
            data = f.read(size)
            if len(data) < 54 or struct.unpack_from(ETHERNET, data)[2] != 0x0800:
                continue
            ip = struct.unpack_from(IP, data, 14)
            if ip[6] != 6:
                continue
            start = 14 + (ip[0] & 15) * 4
            tcp = struct.unpack_from(TCP, data, start)
            payload = data[start + (tcp[4] >> 4) * 4 : 14 + ip[2]]
            yield EPOCH + dt.timedelta(seconds=sec, microseconds=frac // 1000 if nanos else frac), ip[8], tcp[0], ip[9], tcp[1], tcp[5], tcp[2], len(payload), length, payload


def header() -> bytes:
    return struct.pack("<IHHiIII", MAGIC, 2, 4, 0, 0, 1 << 18, 1)


def record(row) -> bytes:
    payload = bytes(row.payload) if row.payload is not None else b"\0" * max(0, row.payload_len or 0)
    ip = struct.pack(IP, 0x45, 0, 40 + len(payload), 0, 0, 64, 6, 0, row.src_ip, row.dst_ip)
    data = struct.pack(ETHERNET, b"\0" * 6, b"\0" * 6, 0x0800) + ip + struct.pack(TCP, row.src_port, row.dst_port, (row.seq or 0) & 0xFFFFFFFF, 0, 0x50, row.flags & 255, 0, 0, 0) + payload
    micros = (row.ts - EPOCH) // dt.timedelta(microseconds=1)
    return struct.pack("<IIII", micros // 1_000_000, micros % 1_000_000, len(data), row.wire_len if row.wire_len is not None else len(data)) + data


def files(folder: str) -> list[str]:
    if os.path.isfile(folder):
        return [folder]
    return sorted(os.path.join(folder, f) for f in os.listdir(folder) if f.endswith(".pcap"))


class FilePart(InputPartition):
    def __init__(self, path: str):
        self.path = path


class Reader(DataSourceReader):
    def __init__(self, folder: str):
        self.folder = folder

    def partitions(self):
        return [FilePart(p) for p in files(self.folder)] or [FilePart("")]

    def read(self, partition):
        if partition.path:
            yield from records(partition.path)


class StreamReader(SimpleDataSourceStreamReader):
    """Files in name order; the offset is the name of the last one read, ``per_batch`` files at a time."""

    def __init__(self, folder: str, per_batch: int):
        self.folder, self.per_batch = folder, per_batch

    def initialOffset(self):
        return {"last": ""}

    def _after(self, start: str, end: str | None = None) -> list[str]:
        names = [p for p in files(self.folder) if os.path.basename(p) > start]
        return [p for p in names if end is None or os.path.basename(p) <= end][: self.per_batch if end is None else None]

    def read(self, start):
        found = self._after(start["last"])
        rows = [r for p in found for r in records(p)]
        return iter(rows), {"last": os.path.basename(found[-1]) if found else start["last"]}

    def readBetweenOffsets(self, start, end):
        return iter([r for p in self._after(start["last"], end["last"]) for r in records(p)])


class Writer(DataSourceWriter):
    def __init__(self, folder: str):
        self.folder = folder

    def write(self, rows):
        os.makedirs(self.folder, exist_ok=True)
        path = os.path.join(self.folder, f".{uuid.uuid4().hex}.part")
        with open(path, "wb") as f:
            f.write(header())
            for row in rows:
                f.write(record(row))
        os.rename(path, os.path.join(self.folder, f"{uuid.uuid4().hex}.pcap"))
        return WriterCommitMessage()


class PcapSource(DataSource):
    @classmethod
    def name(cls):
        return "pcap"

    def schema(self):
        return SCHEMA

    def reader(self, schema):
        return Reader(self.options["path"])

    def simpleStreamReader(self, schema):
        return StreamReader(self.options["path"], int(self.options.get("perBatch", "16")))

    def writer(self, schema, overwrite):
        return Writer(self.options["path"])
