"""A container of image tiles: a descriptive header, an index of tiles, and their payloads.

Layout: the magic bytes, the length of a JSON header (4 bytes, big-endian), the header (name, width, height, channels, codec,
tiles as [id, size]), then the payloads one after the other. The reader plans one input partition a split of whole tiles from
the headers alone; the writer makes one file a value of ``file``.
"""

from __future__ import annotations

import glob
import json
import os
import struct
from collections.abc import Iterator
from dataclasses import dataclass

from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceWriter, InputPartition, WriterCommitMessage
from pyspark.sql.types import StructType

MAGIC = b"TBX1"
SCHEMA = "file string, tile int, codec string, width int, height int, channels int, payload binary"


def write_box(path: str, name: str, tiles: list[tuple[int, bytes]], width: int, height: int, channels: int, codec: str = "raw") -> None:
    header = json.dumps({"name": name, "width": width, "height": height, "channels": channels, "codec": codec, "tiles": [[t, len(p)] for t, p in tiles]}).encode()
    with open(path, "wb") as out:
        out.write(MAGIC + struct.pack(">I", len(header)) + header)
        for _, payload in tiles:
            out.write(payload)


def read_header(path: str) -> tuple[dict, int]:
    """(header, offset of the first payload)."""
    with open(path, "rb") as f:
        if f.read(4) != MAGIC:
            raise ValueError(f"{path} is no tile container")
        (n,) = struct.unpack(">I", f.read(4))
        return json.loads(f.read(n)), 8 + n


def parse(container: bytes) -> list[tuple[int, int, str, bytes]]:
    """(tile, channels, codec, payload) of the tiles of a container's bytes; nothing of bytes that are no container."""
    if container[:4] != MAGIC:
        return []
    (n,) = struct.unpack(">I", container[4:8])
    header, at, out = json.loads(container[8 : 8 + n]), 8 + n, []
    for tile, size in header["tiles"]:
        out.append((tile, header["channels"], header["codec"], container[at : at + size]))
        at += size
    return out


def greedy(sizes: list[int], block: int) -> list[tuple[int, int]]:
    """[first, last) of the splits of whole tiles."""
    out, first, used = [], 0, 0
    for k, n in enumerate(sizes):
        if used and used + n > block:
            out.append((first, k))
            first, used = k, 0
        used += n
    if sizes:
        out.append((first, len(sizes)))
    return out


@dataclass
class Split(InputPartition):
    path: str
    first: int
    last: int


@dataclass
class Written(WriterCommitMessage):
    paths: list


class TileBoxReader(DataSourceReader):
    def __init__(self, path: str, block: int):
        self.path, self.block = path, block

    def partitions(self) -> list[Split]:
        out = []
        for path in sorted(glob.glob(os.path.join(self.path, "*.tbx"))):
            header, _ = read_header(path)
            out += [Split(path, a, b) for a, b in greedy([n for _, n in header["tiles"]], self.block)]
        return out

    def read(self, split: Split) -> Iterator[tuple]:
        header, at = read_header(split.path)
        tiles = header["tiles"]
        with open(split.path, "rb") as f:
            f.seek(at + sum(n for _, n in tiles[: split.first]))
            for tile, n in tiles[split.first : split.last]:
                yield header["name"], tile, header["codec"], header["width"], header["height"], header["channels"], f.read(n)


class TileBoxWriter(DataSourceWriter):
    """Rows come with all tiles of a file in one task, in order: repartition by file and sort within."""

    def __init__(self, path: str):
        self.path = path

    def write(self, rows) -> Written:
        os.makedirs(self.path, exist_ok=True)
        own: dict[str, list] = {}
        for r in rows:
            own.setdefault(r["file"], []).append(r)
        paths = []
        for name, tiles in own.items():
            path = os.path.join(self.path, f"{name}.tbx")
            first = tiles[0]
            write_box(path, name, [(t["tile"], bytes(t["payload"])) for t in sorted(tiles, key=lambda t: t["tile"])], first["width"], first["height"], first["channels"], first["codec"])
            paths.append(path)
        return Written(paths)

    def commit(self, messages) -> None:
        pass

    def abort(self, messages) -> None:
        for m in messages:
            for path in m.paths if m else []:
                if os.path.exists(path):
                    os.remove(path)


class TileBox(DataSource):
    """format("tilebox"), options: path, block (bytes of a split, 64 MiB unless given). Files are on a path all nodes can open."""

    @classmethod
    def name(cls) -> str:
        return "tilebox"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema: StructType) -> TileBoxReader:
        return TileBoxReader(self.options["path"], int(self.options.get("block", 64 << 20)))

    def writer(self, schema: StructType, overwrite: bool) -> TileBoxWriter:
        return TileBoxWriter(self.options["path"])
