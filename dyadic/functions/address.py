"""The address algebra of dyadic nodes as column expressions.

A node (lev, pos) covers the cells [pos << lev, (pos + 1) << lev). ``lev > 0`` is
the gap of that level (left half minus right half), ``lev = -j`` the total of
level j. All values are exact sums; normalised ones are views.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def col(c: Column | str | int) -> Column:
    return F.lit(c) if isinstance(c, int) else F.col(c) if isinstance(c, str) else c


def shl(x: Column | int, n: Column | int) -> Column:
    return F.call_function("shiftleft", col(x).cast("bigint"), col(n).cast("int"))


def shr(x: Column | int, n: Column | int) -> Column:
    return F.call_function("shiftright", col(x).cast("bigint"), col(n).cast("int"))


def bit(x: Column, i: Column | int) -> Column:
    return shr(x, i).bitwiseAND(F.lit(1).cast("bigint"))


def sign(x: Column, lev: Column | int) -> Column:
    """+1 if cell x is in the left half of its node of level ``lev``, else -1."""
    return F.lit(1).cast("bigint") - 2 * bit(x, col(lev) - 1)


def level(lev: Column) -> Column:
    """Level of a node, gap or total."""
    return F.abs(lev)


def parent(lev: Column, pos: Column) -> tuple[Column, Column]:
    return lev + 1, shr(pos, 1)


def children(lev: Column, pos: Column) -> Column:
    return F.array(*[F.struct((lev - 1).alias("lev"), (shl(pos, 1) + k).alias("pos")) for k in (0, 1)])


def support(lev: Column, pos: Column) -> tuple[Column, Column]:
    """First cell and the cell behind the last."""
    return shl(pos, level(lev)), shl(pos + 1, level(lev))


def covers(lev_a: Column, pos_a: Column, lev_b: Column, pos_b: Column) -> Column:
    """Whether node a's cells include node b's."""
    return (level(lev_a) >= level(lev_b)) & (shr(pos_b, level(lev_a) - level(lev_b)) == pos_a)


def ordinal(lev: Column, pos: Column, n: int) -> Column:
    """Place in the linear layout: root total, then gaps from the top level down."""
    return F.when(lev < 0, F.lit(0).cast("bigint")).otherwise(shl(1, F.lit(n) - lev) + pos)


def from_ordinal(o: Column, n: int) -> tuple[Column, Column]:
    top = F.floor(F.log2(o.cast("double"))).cast("int")
    return F.when(o == 0, F.lit(-n)).otherwise(F.lit(n) - top), F.when(o == 0, F.lit(0).cast("bigint")).otherwise(o - shl(1, top))


def path(x: Column, n: int, low: int = 0) -> Column:
    """Array of (lev, pos, w): the gaps over a node of level ``low`` and the root total.

    ``x`` is that node's position; sum(val * w) is its total times 2^(n - low).
    """
    root = F.struct(F.lit(-n).alias("lev"), F.lit(0).cast("bigint").alias("pos"), F.lit(1).cast("bigint").alias("w"))
    if n == low:
        return F.array(root)
    gaps = F.transform(F.sequence(F.lit(low + 1), F.lit(n)), lambda j: F.struct(j.alias("lev"), shr(x, j - low).alias("pos"), (sign(x, j - low) * shl(1, F.lit(n) - j)).alias("w")))
    return F.concat(gaps, F.array(root))


def leaf_path(x: Column, n: int, totals: list[int] | None = None) -> Column:
    """Array of (lev, pos, sg): what cell x adds to; totals of the given levels (default: the root's)."""
    ends = [F.struct(F.lit(-t).alias("lev"), shr(x, t).alias("pos"), F.lit(1).cast("bigint").alias("sg")) for t in ([n] if totals is None else totals)]
    if n == 0:
        return F.array(*ends)
    gaps = F.transform(F.sequence(F.lit(1), F.lit(n)), lambda j: F.struct(j.alias("lev"), shr(x, j).alias("pos"), sign(x, j).alias("sg")))
    return F.concat(gaps, F.array(*ends))


def split_path(k: Column, m: int, n: int) -> Column:
    """Array of (lev, pos, sg): where the total of chunk k (level m) goes: all gaps above, and the root total."""
    root = F.struct(F.lit(-n).alias("lev"), F.lit(0).cast("bigint").alias("pos"), F.lit(1).cast("bigint").alias("sg"))
    if n == m:
        return F.array(root)
    gaps = F.transform(F.sequence(F.lit(m + 1), F.lit(n)), lambda j: F.struct(j.alias("lev"), shr(k, j - m).alias("pos"), sign(k, j - m).alias("sg")))
    return F.concat(gaps, F.array(root))


def range_path(low: Column, high: Column, n: int) -> Column:
    """Array of (lev, pos, w) with sum(val * w) = 2^n times the sum over [low, high): the two boundary nodes of each level and the root."""
    root = F.array(F.struct(F.lit(-n).alias("lev"), F.lit(0).cast("bigint").alias("pos"), (high - low).cast("bigint").alias("w")))
    if n == 0:
        return root

    def overlap(a: Column, b: Column) -> Column:
        return F.greatest(F.least(high, b) - F.greatest(low, a), F.lit(0).cast("bigint"))

    def node(j: Column, pos: Column) -> Column:
        start, half = shl(pos, j), shl(1, j - 1)
        w = (overlap(start, start + half) - overlap(start + half, start + 2 * half)) * shl(1, F.lit(n) - j)
        return F.struct(j.alias("lev"), pos.alias("pos"), w.alias("w"))

    both = F.flatten(F.transform(F.sequence(F.lit(1), F.lit(n)), lambda j: F.array_distinct(F.array(node(j, shr(low, j)), node(j, shr(high - 1, j))))))
    return F.concat(F.filter(both, lambda x: x["w"] != 0), root)


def is_dyadic(low: Column, high: Column) -> Column:
    size = high - low
    return (size > 0) & (size.bitwiseAND(size - 1) == 0) & (F.pmod(low, size) == 0)


def dyadic_cover(low: int, high: int) -> list[tuple[int, int]]:
    """Fewest dyadic nodes (level, position) whose union is [low, high), from left to right."""
    out = []
    while low < high:
        j = (low & -low).bit_length() - 1 if low else (high - low).bit_length() - 1
        while low + (1 << j) > high:
            j -= 1
        out.append((j, low >> j))
        low += 1 << j
    return out


def cubic_cover(box: list[tuple[int, int]]) -> list[tuple[int, tuple[int, ...]]]:
    """Cubes (level, positions) whose disjoint union is a box of any sides."""
    pieces = [[]]
    for low, high in box:
        pieces = [[*p, node] for p in pieces for node in dyadic_cover(low, high)]
    out = []
    for piece in pieces:
        least = min(j for j, _ in piece)
        corners = [[]]
        for j, k in piece:
            corners = [[*c, (k << (j - least)) + t] for c in corners for t in range(1 << (j - least))]
        out += [(least, tuple(c)) for c in corners]
    return out


def z_order(positions: list[Column], bits: int) -> Column:
    """Bits of equal-sided positions interleaved, the first position's lowest bit last."""
    d = len(positions)
    terms = [shl(bit(p, j), d * j + (d - 1 - i)) for i, p in enumerate(positions) for j in range(bits)]
    out = F.lit(0).cast("bigint")
    for t in terms:
        out = out.bitwiseOR(t)
    return out


def band_of(lev: Column, b: int, n: int, anchor: str = "leaf") -> Column:
    """Band of tiles of a gap; totals of tile roots belong to the tile they top (leaf anchor)."""
    if anchor == "root":
        return F.when(lev < 0, F.lit(0)).otherwise(F.floor((F.lit(n) - lev) / b)).cast("int")
    gap = F.floor((lev - 1) / b).cast("int")
    return F.when(lev < 0, F.lit(max(0, -(-n // b) - 1))).otherwise(gap)


def tile_of(lev: Column, pos: Column, b: int, n: int) -> tuple[Column, Column, Column]:
    """(band, tile position, slot) of a node, leaf-anchored: heap number inside the tile, 0 for the tile's total.

    Totals of levels that are a multiple of ``b`` are the totals of their tiles;
    the root's belongs to the top tile, complete or not.
    """
    top = -(-n // b) * b if n else b
    band = F.when(lev < 0, F.when(-lev == n, F.lit(top // b - 1)).otherwise((-lev / b).cast("int") - 1)).otherwise(F.floor((lev - 1) / b).cast("int"))
    height = (band + 1) * b - lev
    tpos = F.when(lev < 0, F.when(-lev == n, F.lit(0).cast("bigint")).otherwise(pos)).otherwise(shr(pos, height))
    slot = F.when(lev < 0, F.lit(0).cast("bigint")).otherwise(shl(1, height) + F.pmod(pos, shl(1, height)))
    return band.cast("int"), tpos, slot
