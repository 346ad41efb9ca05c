"""Run-length codes of bitmaps: numpy kernels, Arrow functions, table functions and SQL registration.

Array form: structs (bit, len), first run first, no empty runs. Binary form: one byte with the first bit, then the lengths as
LEB128; an empty bitmap is empty.
"""

from __future__ import annotations

import zlib

import numpy as np
import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, BinaryType, IntegerType, LongType, StringType, StructType

RUNS = "array<struct<bit:int,len:int>>"


def runs_of(bits: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(bit, length) of every run."""
    if not len(bits):
        return np.empty(0, np.int64), np.empty(0, np.int64)
    edges = np.flatnonzero(np.diff(bits)) + 1
    starts = np.concatenate(([0], edges))
    return bits[starts].astype(np.int64), np.diff(np.concatenate((starts, [len(bits)])))


def to_binary(bits: np.ndarray) -> bytes:
    first, lengths = runs_of(bits)
    if not len(lengths):
        return b""
    out = bytearray([int(first[0])])
    for n in lengths.tolist():
        while n > 127:
            out.append(n & 127 | 128)
            n >>= 7
        out.append(n)
    return bytes(out)


def from_binary(code: bytes) -> np.ndarray:
    if not code:
        return np.empty(0, np.uint8)
    lengths, n, shift = [], 0, 0
    for b in code[1:]:
        n |= (b & 127) << shift
        shift += 7
        if b < 128:
            lengths.append(n)
            n = shift = 0
    bits = (np.arange(len(lengths)) + code[0]) % 2
    return np.repeat(bits.astype(np.uint8), lengths)


#: Fixed values of the format: its signature, and samples a pixel by colour type (grey, RGB, grey and alpha, RGBA).
PNG_SIGNATURE, PNG_SAMPLES = b"\x89PNG\r\n\x1a\n", {0: 1, 2: 3, 4: 2, 6: 4}


def decode_payload(payload: bytes, codec: str) -> bytes:
    """Raw samples of a payload, row by row. JPEG files are read by the engine's image source instead (``sources.images``)."""
    if codec == "raw":
        return payload
    if codec == "deflate":
        return zlib.decompress(payload)
    if codec == "png":
        return decode_png(payload)
    raise ValueError(f"unknown codec {codec}")


def decode_png(payload: bytes) -> bytes:
    """Samples of a picture with 8 bits a sample, not interlaced and without a palette."""
    if not payload.startswith(PNG_SIGNATURE):
        raise ValueError("no PNG signature")
    at, packed, head = 8, [], None
    while at + 12 <= len(payload):
        size, kind = int.from_bytes(payload[at : at + 4], "big"), payload[at + 4 : at + 8]
        body = payload[at + 8 : at + 8 + size]
        if kind == b"IHDR":
            head = body
        elif kind == b"IDAT":
            packed.append(body)
        elif kind == b"IEND":
            break
        at += 12 + size
    if head is None or head[8] != 8 or head[9] not in PNG_SAMPLES or head[12]:
        raise ValueError("a picture of another kind than 8 bits, grey or RGB, not interlaced")
    width, height, step = int.from_bytes(head[:4], "big"), int.from_bytes(head[4:8], "big"), PNG_SAMPLES[head[9]]
    line = width * step
    lines = np.frombuffer(zlib.decompress(b"".join(packed)), dtype=np.uint8).reshape(height, line + 1)
    out = np.zeros((height + 1, line + step), dtype=np.uint8)  # a row above and a pixel to the left hold zeros
    for y in range(height):
        own, above, row = lines[y, 1:], out[y], out[y + 1]
        how = lines[y, 0]
        if how == 0:
            row[step:] = own
        elif how == 2:
            row[step:] = own + above[step:]
        elif how == 1:
            for k in range(step):
                row[step + k :: step] = np.cumsum(own[k::step], dtype=np.uint64).astype(np.uint8)
        elif how in (3, 4):
            up, now = above.tolist(), [0] * step
            for k, v in enumerate(own.tolist()):
                a, b, c = now[k], up[k + step], up[k]
                if how == 3:
                    guess = (a + b) // 2
                else:
                    p = a + b - c
                    guess = min((abs(p - a), 0, a), (abs(p - b), 1, b), (abs(p - c), 2, c))[2]
                now.append((v + guess) & 255)
            row[step:] = now[step:]
        else:
            raise ValueError("unknown filter")
    return out[1:, step:].tobytes()


def encode_png(samples: bytes, width: int, channels: int, how: int = 0) -> bytes:
    """A picture of whole rows of 8-bit samples; filter 0 (none) or 2 (difference to the row above)."""
    kind = {n: k for k, n in PNG_SAMPLES.items()}[channels]
    rows = np.frombuffer(samples, dtype=np.uint8).reshape(-1, width * channels)
    body = rows if how == 0 else np.diff(rows, axis=0, prepend=np.zeros((1, rows.shape[1]), dtype=np.uint8))
    lines = np.concatenate((np.full((len(rows), 1), how, dtype=np.uint8), body), axis=1).tobytes()
    chunk = lambda name, data: len(data).to_bytes(4, "big") + name + data + zlib.crc32(name + data).to_bytes(4, "big")
    head = width.to_bytes(4, "big") + len(rows).to_bytes(4, "big") + bytes([8, kind, 0, 0, 0])
    return PNG_SIGNATURE + chunk(b"IHDR", head) + chunk(b"IDAT", zlib.compress(lines)) + chunk(b"IEND", b"")


@F.pandas_udf(BinaryType())
def png_of(payloads: pd.Series, channels: pd.Series) -> pd.Series:
    """Payloads of raw samples as pictures of one row; samples that fill no pixel are left out, and no pixels are no picture."""
    one = lambda p, c: encode_png(p[: len(p) // c * c], len(p) // c, c) if len(p) >= c else b""
    return pd.Series([None if p is None else one(bytes(p), c) for p, c in zip(payloads, channels, strict=True)])


def bad_bits(samples: np.ndarray, lo, hi, side: str = "both", strict: bool = True) -> np.ndarray:
    """One bit a pixel from samples[pixels, channels]: 1 where all samples are below lo or all above hi."""
    low = (samples < lo) if strict else (samples <= lo)
    high = (samples > hi) if strict else (samples >= hi)
    dark, bright = low.all(axis=1), high.all(axis=1)
    return {"low": dark, "high": bright, "both": dark | bright}[side].astype(np.uint8)


def rle_popcount(runs: Column) -> Column:
    """Number of ones, without decoding."""
    return F.aggregate(runs, F.lit(0).cast("long"), lambda a, r: a + F.when(r["bit"] == 1, r["len"]).otherwise(0))


def rle_length(runs: Column) -> Column:
    return F.aggregate(runs, F.lit(0).cast("long"), lambda a, r: a + r["len"])


def rle_decode(runs: Column) -> Column:
    """Array of bits."""
    return F.flatten(F.transform(runs, lambda r: F.array_repeat(r["bit"], r["len"])))


def rle_bit(runs: Column, pos: Column) -> Column:
    """The bit at a position (from 0), null beyond the end."""
    start = F.struct(F.lit(0).cast("long").alias("at"), F.lit(None).cast("int").alias("bit"))

    def step(a: Column, r: Column) -> Column:
        here = a["bit"].isNull() & (pos >= a["at"]) & (pos < a["at"] + r["len"])
        return F.struct((a["at"] + r["len"]).alias("at"), F.when(here, r["bit"]).otherwise(a["bit"]).alias("bit"))

    return F.aggregate(runs, start, step, lambda a: a["bit"])


@F.pandas_udf(BinaryType())
def rle_pack(bits: pd.Series) -> pd.Series:
    """Binary form of arrays of bits."""
    return bits.map(lambda b: to_binary(np.asarray(b, dtype=np.uint8)))


@F.pandas_udf(ArrayType(IntegerType()))
def rle_unpack(codes: pd.Series) -> pd.Series:
    return codes.map(lambda c: from_binary(bytes(c)).astype(np.int32))


@F.udtf(returnType=StructType().add("pos", IntegerType()).add("bit", IntegerType()))
class RleExplode:
    """Rows (pos, bit) of a binary code."""

    def eval(self, code: bytes):
        for i, b in enumerate(from_binary(bytes(code)).tolist()):
            yield i, b


@F.udtf(returnType=StructType().add("gx", LongType()).add("gy", LongType()))
class BoxCells:
    """The grid cells that a box touches."""

    def eval(self, x0: int, y0: int, x1: int, y1: int, cell: int):
        for gx in range(x0 // cell, x1 // cell + 1):
            for gy in range(y0 // cell, y1 // cell + 1):
                yield gx, gy


@F.udtf(returnType=StructType().add("tile", LongType()).add("channels", IntegerType()).add("codec", StringType()).add("payload", BinaryType()))
class TileParse:
    """The tiles of a container's bytes."""

    def eval(self, container: bytes):
        from geobulk.sources.tilebox import parse

        yield from parse(bytes(container))


@F.pandas_udf(ArrayType(LongType()))
def mbr_union(lows: pd.Series, highs: pd.Series) -> list:
    """Bounding box of boxes of any number of dimensions: the least of the lower corners, then the greatest of the upper ones."""
    return [int(v) for v in np.stack(lows.to_list()).min(axis=0)] + [int(v) for v in np.stack(highs.to_list()).max(axis=0)]


@F.pandas_udf(BinaryType())
def rle_concat(tiles: pd.Series, codes: pd.Series) -> bytes:
    """The binary code of a file from those of its tiles, in the order of the tiles."""
    order = np.argsort(tiles.to_numpy(), kind="stable")
    return to_binary(np.concatenate([from_binary(bytes(codes.iloc[k])) for k in order]))


@F.udtf(returnType=StructType().add("lo", LongType()).add("hi", LongType()))
class ZRanges:
    """Code ranges that cover a box."""

    def eval(self, x0: int, y0: int, x1: int, y1: int, most: int):
        from geobulk.operators.search import z_cover

        yield from z_cover((x0, y0, x1, y1), max_ranges=most)


def register(spark: SparkSession) -> None:
    """Make the functions available to SQL. The first three are SQL bodies that the optimizer inlines."""
    bits = " + ".join(f"((x >> {k} & 1L) << {2 * k}) + ((y >> {k} & 1L) << {2 * k + 1})" for k in range(16))
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION z_order(x BIGINT, y BIGINT) RETURNS BIGINT RETURN {bits}")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION bad_pixel(s ARRAY<INT>, lo INT, hi INT) RETURNS BOOLEAN RETURN array_max(s) < lo OR array_min(s) > hi")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION rle_ones(r {RUNS.upper().replace('BIT:', 'bit:').replace('LEN:', 'len:')}) RETURNS BIGINT RETURN aggregate(r, 0L, (a, x) -> a + IF(x.bit = 1, x.len, 0))")
    spark.udf.register("rle_pack", rle_pack)
    spark.udf.register("rle_unpack", rle_unpack)
    spark.udtf.register("rle_explode", RleExplode)
    spark.udtf.register("z_ranges", ZRanges)
    spark.udtf.register("box_cells", BoxCells)
    spark.udtf.register("tile_parse", TileParse)
    spark.udf.register("mbr_union", mbr_union)
    spark.udf.register("rle_concat", rle_concat)
    from .curves import hilbert_arrow

    spark.udf.register("hilbert", hilbert_arrow)
