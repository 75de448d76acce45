"""Space-filling keys of grid cells: Hilbert, Morton and row-major, and the Hilbert inverse.

The Hilbert curve is the one of Skilling's published bit transform. From a plain
version of it an automaton is derived: two cells are in the same state if the
curve runs alike through their 64 grandchildren. A key is then a fold
over bit positions, with one table look-up per bit.
"""

from __future__ import annotations

from functools import cache

from pyspark.sql import Column
from pyspark.sql import functions as F


def transform_key(cell: tuple[int, int, int], bits: int) -> int:
    """Key of one cell by the bit transform (the reference for tests and for the automaton)."""
    v = list(cell)
    for level in range(bits - 1, 0, -1):
        low = (1 << level) - 1
        for i in range(3):
            if v[i] >> level & 1:
                v[0] ^= low
            else:
                swap = (v[0] ^ v[i]) & low
                v[0] ^= swap
                v[i] ^= swap
    v[1] ^= v[0]
    v[2] ^= v[1]
    flip = 0
    for level in range(bits - 1, 0, -1):
        if v[2] >> level & 1:
            flip ^= (1 << level) - 1
    key = 0
    for level in range(bits - 1, -1, -1):
        for i in range(3):
            key = key << 1 | ((v[i] ^ flip) >> level & 1)
    return key


def _octant(o: int) -> tuple[int, int, int]:
    return o >> 2 & 1, o >> 1 & 1, o & 1


@cache
def automaton() -> tuple[tuple[int, ...], tuple[int, ...]]:
    """Forward and inverse tables: entry ``8 * state + octant`` (or digit) is ``digit (or octant) + 8 * next state``."""

    def below(cell: tuple[int, int, int], o: int) -> tuple[int, int, int]:
        return tuple(2 * c + d for c, d in zip(cell, _octant(o), strict=True))

    def shape(cell: tuple[int, int, int], depth: int) -> tuple[int, ...]:
        keys = [transform_key(below(below(cell, a), b), depth + 2) for a in range(8) for b in range(8)]
        return tuple(k - min(keys) for k in keys)

    number, queue, rows = {shape((0, 0, 0), 0): 0}, [((0, 0, 0), 0)], []
    for cell, depth in queue:
        here = shape(cell, depth)
        row = []
        for o in range(8):
            kid = below(cell, o)
            s = shape(kid, depth + 1)
            if s not in number:
                number[s] = len(number)
                queue.append((kid, depth + 1))
            row.append(here[8 * o] // 8 + 8 * number[s])
        rows.append(row)
    forward = tuple(x for row in rows for x in row)
    inverse = [0] * len(forward)
    for state in range(len(rows)):
        for o, x in enumerate(rows[state]):
            inverse[8 * state + x % 8] = o + 8 * (x // 8)
    return forward, tuple(inverse)


def _fold(bits: int, table: tuple[int, ...], start: Column, entry, finish) -> Column:
    literal = F.array(*[F.lit(x) for x in table])

    def step(acc: Column, level: Column) -> Column:
        return entry(acc, level, lambda i: F.element_at(literal, (i + 1).cast("int")))

    return F.aggregate(F.sequence(F.lit(bits - 1), F.lit(0), F.lit(-1)), start, step, finish)


def hilbert_key(cx: Column, cy: Column, ct: Column, bits: int) -> Column:
    """Hilbert key of a cell as a long; a JVM fold, evaluated once per piece."""
    axes = [c.cast("long") for c in (cx, cy, ct)]

    def entry(acc: Column, level: Column, look) -> Column:
        bit = [F.call_function("mod", F.floor(a / F.pow(F.lit(2.0), level)), F.lit(2)).cast("int") for a in axes]
        found = look(acc["state"] * 8 + bit[0] * 4 + bit[1] * 2 + bit[2])
        return F.struct((acc["key"] * 8 + found % 8).alias("key"), F.floor(found / 8).cast("int").alias("state"))

    start = F.struct(F.lit(0).cast("long").alias("key"), F.lit(0).cast("int").alias("state"))
    return _fold(bits, automaton()[0], start, entry, lambda acc: acc["key"])


def hilbert_cell(key: Column, bits: int) -> Column:
    """Inverse: struct of cx, cy, ct."""

    def entry(acc: Column, level: Column, look) -> Column:
        digit = F.floor(key / F.pow(F.lit(8.0), level)).cast("long") % 8
        found = look(acc["state"] * 8 + digit.cast("int"))
        o = found % 8
        named = [(acc[c] * 2 + F.floor(o / (1 << s)).cast("int") % 2).cast("int").alias(c) for c, s in (("cx", 2), ("cy", 1), ("ct", 0))]
        return F.struct(*named, F.floor(found / 8).cast("int").alias("state"))

    start = F.struct(*[F.lit(0).cast("int").alias(c) for c in ("cx", "cy", "ct", "state")])
    return _fold(bits, automaton()[1], start, entry, lambda acc: F.struct(acc["cx"].alias("cx"), acc["cy"].alias("cy"), acc["ct"].alias("ct")))


def morton_key(cx: Column, cy: Column, ct: Column, bits: int) -> Column:
    """Bits of the three axes interleaved."""
    key = F.lit(0).cast("long")
    for b in range(bits):
        for c, s in ((cx, 2), (cy, 1), (ct, 0)):
            key = key.bitwiseOR(F.shiftleft(F.shiftright(c.cast("long"), b).bitwiseAND(F.lit(1).cast("long")), 3 * b + s))
    return key


def rowmajor_key(cx: Column, cy: Column, ct: Column, bits: int) -> Column:
    return F.shiftleft(cx.cast("long"), 2 * bits).bitwiseOR(F.shiftleft(cy.cast("long"), bits)).bitwiseOR(ct.cast("long"))


KEYS = {"hilbert": hilbert_key, "zorder": morton_key, "rowmajor": rowmajor_key}


def hilbert_sql(source: str, bits: int, keep: str = "cx, cy, ct") -> str:
    """DuckDB SELECT of the keys of ``source`` (cx, cy, ct) by the bit transform, one nested SELECT per step."""
    sql = f"select {keep}, cast(cx as bigint) as v0, cast(cy as bigint) as v1, cast(ct as bigint) as v2 from {source}"
    for level in range(bits - 1, 0, -1):
        low = (1 << level) - 1
        sql = f"select {keep}, case when (v0 >> {level}) & 1 = 1 then xor(v0, {low}) else v0 end as v0, v1, v2 from ({sql})"
        for i in (1, 2):
            on = f"(v{i} >> {level}) & 1 = 1"
            swap = f"(xor(v0, v{i}) & {low})"
            rest = [f"v{j}" for j in (1, 2) if j != i]
            sql = f"select {keep}, case when {on} then xor(v0, {low}) else xor(v0, {swap}) end as v0, case when {on} then v{i} else xor(v{i}, {swap}) end as v{i}, {rest[0]} from ({sql})"
    sql = f"select {keep}, v0, xor(v1, v0) as v1, xor(v2, xor(v1, v0)) as v2 from ({sql})"
    flip = "0"
    for level in range(bits - 1, 0, -1):
        flip = f"xor({flip}, case when (v2 >> {level}) & 1 = 1 then {(1 << level) - 1} else 0 end)"
    sql = f"select {keep}, xor(v0, f) as v0, xor(v1, f) as v1, xor(v2, f) as v2 from (select *, cast({flip} as bigint) as f from ({sql}))"
    digits = " + ".join(f"((v{i} >> {level}) & 1) * {1 << (3 * level + 2 - i)}" for level in range(bits) for i in range(3))
    return f"select {keep}, cast({digits} as bigint) as key from ({sql})"
