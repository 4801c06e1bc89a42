"""Orders of grid cells as native columns: Hilbert with its inverse, Morton, row-major.

The Hilbert index walks four bits of both coordinates at a time through a small automaton.  A state
says whether the quadrant's axes are swapped and whether both are mirrored; the two facts start as
false at the top.  Coordinates are padded to whole groups of four bits, and every padded level swaps
the axes once, so the start state is swapped where the padding is odd.

The index of an enclosing block is the cell's index shifted right by two bits a level, never the
index of halved coordinates with other padding.
"""

from __future__ import annotations

from functools import lru_cache

from pyspark.sql import Column
from pyspark.sql import functions as F

MAX_BITS = 31


def _step(state: int, x: int, y: int) -> tuple[int, int]:
    """Quadrant number of one bit pair and the state inside it; bit 0 of a state: swapped, bit 1: mirrored."""
    if state & 1:
        x, y = y, x
    if state & 2:
        x, y = 1 - x, 1 - y
    quadrant = 3 * x ^ y
    return quadrant, state ^ (1, 0, 0, 3)[quadrant]


@lru_cache(maxsize=1)
def forward_table() -> list[int]:
    """For state, four bits of x and four bits of y: the next state above eight bits of index."""
    out = []
    for start in range(4):
        for x in range(16):
            for y in range(16):
                state, key = start, 0
                for b in (3, 2, 1, 0):
                    q, state = _step(state, x >> b & 1, y >> b & 1)
                    key = key << 2 | q
                out.append(state << 8 | key)
    return out


@lru_cache(maxsize=1)
def inverse_table() -> list[int]:
    """For state and eight bits of index: the next state above four bits of x and of y."""
    out = [0] * 1024
    for at, packed in enumerate(forward_table()):
        out[(at >> 8) << 8 | packed & 255] = packed >> 8 << 8 | at & 255
    return out


def _array(values: list[int]) -> Column:
    return F.expr(f"array({','.join(map(str, values))})")


def _col(c: Column | str) -> Column:
    return F.col(c) if isinstance(c, str) else c


def _groups(bits: int) -> tuple[int, int]:
    if not 1 <= bits <= MAX_BITS:
        raise ValueError(f"between 1 and {MAX_BITS} bits an axis")
    groups = -(-bits // 4)
    return groups, (4 * groups - bits) % 2


def hilbert(i: Column | str, j: Column | str, bits: int) -> Column:
    """Index of cell (i, j) on a grid of ``2 ** bits`` cells an axis, as a long."""
    groups, state = _groups(bits)
    i, j, table = _col(i).cast("int"), _col(j).cast("int"), _array(forward_table())
    at, key = F.lit(state * 256), F.lit(0).cast("long")
    for g in reversed(range(groups)):
        packed = F.get(table, at + F.shiftright(i, 4 * g).bitwiseAND(15) * 16 + F.shiftright(j, 4 * g).bitwiseAND(15))
        key = key + F.shiftleft(packed.bitwiseAND(255).cast("long"), 8 * g)
        at = F.shiftright(packed, 8) * 256
    return key


def unhilbert(key: Column | str, bits: int) -> tuple[Column, Column]:
    """Cell (i, j) of an index."""
    groups, state = _groups(bits)
    key, table = _col(key).cast("long"), _array(inverse_table())
    at, i, j = F.lit(state * 256), F.lit(0), F.lit(0)
    for g in reversed(range(groups)):
        packed = F.get(table, at + F.shiftright(key, 8 * g).bitwiseAND(255).cast("int"))
        i = i + F.shiftleft(F.shiftright(packed, 4).bitwiseAND(15), 4 * g)
        j = j + F.shiftleft(packed.bitwiseAND(15), 4 * g)
        at = F.shiftright(packed, 8) * 256
    return i, j


def morton(i: Column | str, j: Column | str, bits: int) -> Column:
    """Index by interleaved bits, those of i above those of j."""
    out = F.lit(0).cast("long")
    for b in range(bits):
        for c, up in ((_col(i), 1), (_col(j), 0)):
            out = out + F.shiftleft(F.shiftright(c.cast("long"), b).bitwiseAND(1), 2 * b + up)
    return out


def rowmajor(i: Column | str, j: Column | str, bits: int) -> Column:
    return F.shiftleft(_col(i).cast("long"), bits) + _col(j).cast("long")


ORDERS = {"hilbert": hilbert, "morton": morton, "rowmajor": rowmajor}


def ancestor(key: Column | str, levels: int) -> Column:
    """Index of the block that encloses a cell, ``levels`` bisections up."""
    return F.shiftright(_col(key), 2 * levels)


def path4(key: Column | str, depth: int) -> Column:
    """The index as one digit 0 to 3 a level, so that a prefix names an enclosing block."""
    return F.lpad(F.conv(_col(key).cast("string"), 10, 4), depth, "0")
