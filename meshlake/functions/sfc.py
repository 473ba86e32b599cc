"""Space-filling curves as column expressions: Hilbert (cubic and unequal axes), Morton and row-major order.

The Hilbert index reads one bit of x, y and z at a time, from the most significant down, and steps through a table of 12 states; the table is generated
below from the published rotation and reflected-Gray-code construction of compact Hilbert indices.  Up to UNROLLED bits the steps are
unrolled, so that they stay in generated code; more bits use a fold over the bit positions.
"""

from __future__ import annotations

from functools import cache

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

UNROLLED = 8
_TURNS = (0, 1, 1, 2, 2, 1, 1, 0)


def _rotl(v: int, n: int) -> int:
    n %= 3
    return ((v << n) | (v >> (3 - n))) & 7


def _entry(w: int) -> int:
    u = 2 * ((w - 1) // 2) if w else 0
    return u ^ (u >> 1)


@cache
def tables() -> tuple[tuple[int, ...], tuple[int, ...]]:
    """(forward, backward): forward[8 * state + octant] = 16 * digit + next state; backward[8 * state + digit] = 16 * octant + next state."""
    states, forward = [(0, 0)], []
    for e, d in states:  # grows while it is walked
        row = [0] * 8
        for w in range(8):
            octant = _rotl(w ^ (w >> 1), d + 1) ^ e
            after = (e ^ _rotl(_entry(w), d + 1), (d + _TURNS[w] + 1) % 3)
            row[octant] = (w, after)
            if after not in states:
                states.append(after)
        forward.append(row)
    # States are numbered in the order in which scanning octants meets them.
    order, queue = {(0, 0): 0}, [(0, 0)]
    for s in queue:
        for _, after in forward[states.index(s)]:
            if after not in order:
                order[after] = len(order)
                queue.append(after)
    ahead, back = [0] * (8 * len(order)), [0] * (8 * len(order))
    for s, k in order.items():
        for octant, (w, after) in enumerate(forward[states.index(s)]):
            ahead[8 * k + octant] = 16 * w + order[after]
            back[8 * k + w] = 16 * octant + order[after]
    return tuple(ahead), tuple(back)


def _bit(c: Column, i: int) -> Column:
    return F.shiftright(c, i).bitwiseAND(1)


def _octant(x: Column, y: Column, z: Column, i: int) -> Column:
    return _bit(x, i) + _bit(y, i) * 2 + _bit(z, i) * 4


def _table(values: tuple[int, ...]) -> Column:
    return F.array(*map(F.lit, values))


def _walk(symbols: list[Column], values: tuple[int, ...]) -> list[Column]:
    """Table entries met when the symbols are read from state 0."""
    met: list[Column] = []
    for s in symbols:
        state = met[-1].bitwiseAND(15) * 8 if met else F.lit(0)
        met.append(F.element_at(_table(values), (state + s + 1).cast("int")))
    return met


def hilbert_encode(x: Column, y: Column, z: Column, bits: int) -> Column:
    """The place of cell (x, y, z) of a grid of 2^bits cells an axis on the Hilbert curve (long)."""
    x, y, z = (c.cast("long") for c in (x, y, z))
    if bits <= UNROLLED:
        met = _walk([_octant(x, y, z, i) for i in range(bits - 1, -1, -1)], tables()[0])
        out = F.lit(0).cast("long")
        for k, m in enumerate(met):
            out = out + F.shiftleft(F.shiftright(m, 4).cast("long"), 3 * (bits - 1 - k))
        return out
    steps = F.sequence(F.lit(bits - 1), F.lit(0), F.lit(-1))
    one = lambda c, i: F.call_function("getbit", c, i).cast("long")
    fold = F.aggregate(
        steps, F.struct(F.lit(0).cast("long").alias("out"), F.lit(0).cast("long").alias("state")),
        lambda a, i: _folded(a, one(x, i) + one(y, i) * 2 + one(z, i) * 4, tables()[0]),
    )
    return fold["out"]


def _folded(a: Column, symbol: Column, values: tuple[int, ...]) -> Column:
    entry = F.element_at(_table(values), (a["state"] * 8 + symbol + 1).cast("int")).cast("long")
    return F.struct((a["out"] * 8 + F.shiftright(entry, 4)).alias("out"), entry.bitwiseAND(15).alias("state"))


def hilbert_decode(sfc: Column, bits: int) -> Column:
    """struct(x, y, z) of a place on the curve."""
    s = sfc.cast("long")
    if bits <= UNROLLED:
        digits = [F.shiftright(s, 3 * i).bitwiseAND(7) for i in range(bits - 1, -1, -1)]
        octants = [F.shiftright(m, 4) for m in _walk(digits, tables()[1])]
        axis = lambda k: sum((F.shiftleft(F.shiftright(o, k).bitwiseAND(1), bits - 1 - i) for i, o in enumerate(octants)), F.lit(0)).cast("int")
        return F.struct(axis(0).alias("x"), axis(1).alias("y"), axis(2).alias("z"))
    bit = lambda i: F.call_function("getbit", s, i).cast("long")
    zero = F.lit(0).cast("long")

    def step(a: Column, i: Column) -> Column:
        digit = bit(i * 3) + bit(i * 3 + 1) * 2 + bit(i * 3 + 2) * 4
        entry = F.element_at(_table(tables()[1]), (a["state"] * 8 + digit + 1).cast("int")).cast("long")
        axis = lambda n, k: (a[n] * 2 + F.shiftright(entry, 4 + k).bitwiseAND(1)).alias(n)
        return F.struct(axis("x", 0), axis("y", 1), axis("z", 2), entry.bitwiseAND(15).alias("state"))

    out = F.aggregate(F.sequence(F.lit(bits - 1), F.lit(0), F.lit(-1)), F.struct(zero.alias("x"), zero.alias("y"), zero.alias("z"), zero.alias("state")), step)
    return F.struct(out["x"].cast("int").alias("x"), out["y"].cast("int").alias("y"), out["z"].cast("int").alias("z"))


def hilbert_encode_compact(x: Column, y: Column, z: Column, bits: tuple[int, int, int]) -> Column:
    """Hilbert index of a grid of 2^bits[k] cells along axis k, dense in [0, 2^sum(bits)).

    The grid is cut into equal cubes of the shortest axis's bits.  Cubes follow one another in a boustrophedon over the spare bits of the longer axes, and each cube's cells
    follow the cubic curve, so the index is dense and a cube's cells stay together.
    """
    low = min(bits)
    axes = [c.cast("long") for c in (x, y, z)]
    high = [F.shiftright(c, low) for c in axes]
    inner = hilbert_encode(*(c.bitwiseAND((1 << low) - 1) for c in axes), low)
    place = F.lit(0).cast("long")
    for c, b in sorted(zip(high, bits, strict=True), key=lambda p: p[1]):
        spare = b - low
        if spare:
            turned = F.when(place.bitwiseAND(1) == 1, F.lit((1 << spare) - 1) - c).otherwise(c)
            place = F.shiftleft(place, spare) + turned
    return F.shiftleft(place, 3 * low) + inner


def morton_encode(x: Column, y: Column, z: Column, bits: int) -> Column:
    """Z-order: the octants' digits as they are."""
    x, y, z = (c.cast("long") for c in (x, y, z))
    return sum((F.shiftleft(_octant(x, y, z, i), 3 * i) for i in range(bits)), F.lit(0).cast("long"))


def rowmajor_encode(x: Column, y: Column, z: Column, bits: int) -> Column:
    return F.shiftleft(F.shiftleft(x.cast("long"), bits) + y, bits) + z


CURVES = {"hilbert": hilbert_encode, "morton": morton_encode, "rowmajor": rowmajor_encode}


def ordinal(df: DataFrame, key: str = "sfc", name: str = "ordinal", block: int = 1 << 16) -> DataFrame:
    """Dense rank of distinct keys (not negative) in two phases: counts of blocks of the key's axis, their prefix sums, and a rank within the block.

    Blocks have fixed borders, so a rank does not depend on how rows were dealt; one holds ``block`` keys at most.
    """
    from pyspark.sql import Window as W

    keys = df.select(key).distinct().withColumn("__block", F.call_function("div", F.col(key), F.lit(block).cast("long")))
    counts = keys.groupBy("__block").agg(F.count("*").alias("__n"))
    before = counts.select(F.col("__block").alias("__b"), F.coalesce(F.sum("__n").over(W.orderBy("__block").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("__before"))  # one row a block
    rank = F.row_number().over(W.partitionBy("__block").orderBy(key)) - 1
    return keys.withColumn("__rank", rank).join(before, F.col("__block") == F.col("__b")).select(key, (F.col("__rank") + F.col("__before")).cast("long").alias(name))
