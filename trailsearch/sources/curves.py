"""Space-filling curves: image cells in Z, Gray or Hilbert order as sequences."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def z_key(x: Column, y: Column, bits: int) -> Column:
    """Interleaves the bits of the two coordinates, x in the higher place."""
    out = F.lit(0).cast("long")
    for b in range(bits):
        out = out + F.shiftleft(F.shiftright(x, b).bitwiseAND(1).cast("long"), 2 * b + 1) + F.shiftleft(F.shiftright(y, b).bitwiseAND(1).cast("long"), 2 * b)
    return out


def gray_key(x: Column, y: Column, bits: int) -> Column:
    """Rank of the interleaved bits in the reflected Gray code."""
    z = z_key(x, y, bits)
    shift = 1
    while shift < 2 * bits:
        z = z.bitwiseXOR(F.shiftright(z, shift))
        shift *= 2
    return z


def hilbert_key(x: Column, y: Column, bits: int) -> Column:
    """Rank on the Hilbert curve, from the highest bit down; each step turns the remaining square."""
    x, y, out = x.cast("long"), y.cast("long"), F.lit(0).cast("long")
    for b in range(bits - 1, -1, -1):
        side = 1 << b
        rx, ry = F.shiftright(x, b).bitwiseAND(1), F.shiftright(y, b).bitwiseAND(1)
        out = out + (3 * rx).bitwiseXOR(ry) * side * side
        x, y = x.bitwiseAND(side - 1), y.bitwiseAND(side - 1)
        fx, fy = F.when(rx == 1, side - 1 - x).otherwise(x), F.when(rx == 1, side - 1 - y).otherwise(y)
        x, y = F.when(ry == 0, fy).otherwise(x), F.when(ry == 0, fx).otherwise(y)
    return out


KEYS = {"z": z_key, "gray": gray_key, "hilbert": hilbert_key}


def curve_order(cells: DataFrame, curve: str, bits: int = 3) -> DataFrame:
    """(seq_id, cell_x, cell_y, vec) -> points in the order of the curve."""
    key = KEYS[curve](F.col("cell_x"), F.col("cell_y"), bits)
    return cells.withColumn("curve_key", key).withColumn("pos", F.row_number().over(Window.partitionBy("seq_id").orderBy("curve_key")).cast("long")).select("seq_id", "pos", "vec", "cell_x", "cell_y", "curve_key")


def curve_cells(bits: int) -> Iterator[tuple[str, int, int, int]]:
    """All cells of a grid with their ranks on the three curves (plain Python, for the table function and tests)."""
    side = 1 << bits
    for x in range(side):
        for y in range(side):
            z = sum(((x >> b & 1) << 2 * b + 1) + ((y >> b & 1) << 2 * b) for b in range(bits))
            g, s = z, 1
            while s < 2 * bits:
                g ^= g >> s
                s *= 2
            h, a, c, q = 0, x, y, side // 2
            while q:
                rx, ry = int(a & q > 0), int(c & q > 0)
                h += q * q * (3 * rx ^ ry)
                a, c = a & q - 1, c & q - 1
                if ry == 0:
                    if rx:
                        a, c = q - 1 - a, q - 1 - c
                    a, c = c, a
                q //= 2
            yield from (("z", x, y, z), ("gray", x, y, g), ("hilbert", x, y, h))
