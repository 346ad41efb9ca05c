"""Space-filling curves as column expressions: points on an integer grid to one code, and back.

All expressions are built-in functions. The Z-order looks bytes up in a literal and stays inside generated code; the Hilbert
curve is a fold over the bits, which the engine interprets, so it has a numpy twin for large inputs.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import LongType

#: Shift and mask of each gathering step, widest first.
SPREAD = ((16, 0x0000FFFF0000FFFF), (8, 0x00FF00FF00FF00FF), (4, 0x0F0F0F0F0F0F0F0F), (2, 0x3333333333333333), (1, 0x5555555555555555))


#: Spread bits of every byte value, by rule: bit k goes to place 2k.
SPREAD_BYTE = [sum((v >> k & 1) << 2 * k for k in range(8)) for v in range(256)]


def _spread(v: Column, bits: int) -> Column:
    """Bits of v on the even places: one look-up a byte, so that predicates on codes stay small when they are pushed down."""
    table, code = F.array(*[F.lit(x).cast("long") for x in SPREAD_BYTE]), None
    for k in range(0, bits, 8):
        byte = F.shiftright(v.cast("long"), k).bitwiseAND(F.lit(255)).cast("int")
        part = F.shiftleft(F.get(table, byte), 2 * k)
        code = part if code is None else code.bitwiseOR(part)
    return code


def z_order(x: Column, y: Column, bits: int = 16) -> Column:
    """Interleaved bits of x (lower) and y; at most 31 bits an axis."""
    if not 1 <= bits <= 31:
        raise ValueError("1 to 31 bits an axis")
    return _spread(x, bits).bitwiseOR(F.shiftleft(_spread(y, bits), 1))


def z_order_nd(axes: list[Column], bits: int) -> Column:
    """Interleaved bits of any number of axes, the first lowest; bits times axes is at most 62."""
    d = len(axes)
    if d * bits > 62:
        raise ValueError("the code has more than 62 bits")
    code = F.lit(0).cast("long")
    for b in range(bits):
        for k, axis in enumerate(axes):
            code = code + F.shiftleft(F.shiftright(axis.cast("long"), b).bitwiseAND(F.lit(1)), b * d + k)
    return code


def z_decode(z: Column) -> tuple[Column, Column]:
    """(x, y) of a Z-order code."""

    def gather(v: Column) -> Column:
        v = v.bitwiseAND(F.lit(SPREAD[-1][1]))
        for (shift, _), mask in zip(reversed(SPREAD), [m for _, m in reversed(SPREAD[:-1])] + [0xFFFFFFFF], strict=True):
            v = v.bitwiseOR(F.shiftright(v, shift)).bitwiseAND(F.lit(mask))
        return v

    return gather(z), gather(F.shiftrightunsigned(z, 1))


def gray_order(x: Column, y: Column, bits: int = 16) -> Column:
    """Rank in the Gray-coded Z-order: neighbours on the curve differ in one bit of the interleaved code."""
    code, shift = z_order(x, y, bits), 1
    while shift < 2 * bits:
        code = code.bitwiseXOR(F.shiftrightunsigned(code, shift))
        shift *= 2
    return code


def sweep(x: Column, y: Column, bits: int = 16, snake: bool = False) -> Column:
    """Column-by-column order; with ``snake`` every other column runs backwards."""
    side = F.lit((1 << bits) - 1).cast("long")
    run = F.when(x.cast("long").bitwiseAND(F.lit(1)) == 1, side - y.cast("long")).otherwise(y.cast("long")) if snake else y.cast("long")
    return F.shiftleft(x.cast("long"), bits) + run


def hilbert(x: Column, y: Column, bits: int = 16) -> Column:
    """Rank on the Hilbert curve by a fold over the bits, highest first."""
    top = (1 << bits) - 1
    state = F.struct(x.cast("long").alias("x"), y.cast("long").alias("y"), F.lit(0).cast("long").alias("d"))

    def step(a: Column, s: Column) -> Column:
        rx = F.when(a["x"].bitwiseAND(s) > 0, 1).otherwise(0)
        ry = F.when(a["y"].bitwiseAND(s) > 0, 1).otherwise(0)
        d = a["d"] + s * s * (3 * rx).bitwiseXOR(ry)
        flip = (ry == 0) & (rx == 1)
        fx, fy = F.when(flip, top - a["x"]).otherwise(a["x"]), F.when(flip, top - a["y"]).otherwise(a["y"])
        return F.struct(F.when(ry == 0, fy).otherwise(fx).alias("x"), F.when(ry == 0, fx).otherwise(fy).alias("y"), d.alias("d"))

    steps = F.array(*[F.lit(1 << b).cast("long") for b in range(bits - 1, -1, -1)])
    return F.aggregate(steps, state, step, lambda a: a["d"])


def hilbert_numpy(x: np.ndarray, y: np.ndarray, bits: int = 16) -> np.ndarray:
    x, y, d, top = x.astype(np.int64).copy(), y.astype(np.int64).copy(), np.zeros(len(x), np.int64), (1 << bits) - 1
    for b in range(bits - 1, -1, -1):
        s = 1 << b
        rx, ry = (x & s > 0).astype(np.int64), (y & s > 0).astype(np.int64)
        d += s * s * ((3 * rx) ^ ry)
        flip = (ry == 0) & (rx == 1)
        x[flip], y[flip] = top - x[flip], top - y[flip]
        swap = ry == 0
        x[swap], y[swap] = y[swap].copy(), x[swap].copy()
    return d


@F.pandas_udf(LongType())
def hilbert_arrow(x: pd.Series, y: pd.Series) -> pd.Series:
    """Arrow twin of the 16-bit Hilbert rank."""
    return pd.Series(hilbert_numpy(x.to_numpy(), y.to_numpy()))


CURVES: dict[str, Callable[[Column, Column], Column]] = {
    "z": z_order,
    "hilbert": hilbert,
    "gray": gray_order,
    "sweep": sweep,
    "snake": lambda x, y: sweep(x, y, snake=True),
}


def curve(name: str) -> Callable[[Column, Column], Column]:
    """The builder of a named curve."""
    if name not in CURVES:
        raise ValueError(f"no curve named {name}; there are {', '.join(CURVES)}")
    return CURVES[name]


def to_grid(df: DataFrame, axes: dict[str, tuple[float, float]], bits: int = 16, policy: str = "reject") -> DataFrame:
    """``df`` with the coordinates of ``axes`` (name -> low and high end) on an integer grid.

    A null coordinate, or one outside its domain, is rejected or, with policy 'clamp', moved to the nearest end; nulls are
    always rejected. The rejected rows are what an anti-join or a count against ``df`` shows.
    """
    cells = 1 << bits
    for name, (lo, hi) in axes.items():
        v = F.col(name)
        if policy == "reject":
            df = df.where(v.isNotNull() & (v >= lo) & (v <= hi))
        elif policy == "clamp":
            df = df.where(v.isNotNull())
            v = F.greatest(F.lit(lo), F.least(F.lit(hi), v))
        else:
            raise ValueError("policy is 'reject' or 'clamp'")
        df = df.withColumn(name, F.least(F.lit(cells - 1).cast("long"), F.floor((v - lo) * cells / (hi - lo)).cast("long")))
    return df
