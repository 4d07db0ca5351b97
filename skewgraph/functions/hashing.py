"""Vertex and edge hashes as column expressions, with their SQL twins.

The portable hash is one linear congruence step with the low sixteen bits dropped; it has
32,768 values, so it serves up to about a thousand shards.  ``wide`` serves more."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

PRIME, FACTOR, ADDEND, RANGE = 2147483647, 1103515245, 12345, 2147483648


def _col(v: Column | str) -> Column:
    return F.col(v) if isinstance(v, str) else v


def vertex_hash(v: Column | str, p: int) -> Column:
    v = _col(v)
    return (F.shiftright((F.pmod(v, F.lit(PRIME)) * F.lit(FACTOR).cast("long") + F.lit(ADDEND)) % F.lit(RANGE), 16) % F.lit(p)).cast("int")


def pair_hash(a: Column | str, b: Column | str, p: int) -> Column:
    a, b = _col(a), _col(b)
    return vertex_hash(F.pmod(a, F.lit(PRIME)) * F.lit(31) + F.pmod(b, F.lit(PRIME)), p)


def spread(v: np.ndarray) -> np.ndarray:
    """The fifteen bits behind ``vertex_hash``, for arrays of numbers that are not negative."""
    return (v % PRIME * FACTOR + ADDEND & RANGE - 1) >> 16


def xxhash_int(v: np.ndarray, seed: np.ndarray) -> np.ndarray:
    """What ``xxhash64`` makes of a further int column, from the hash of the columns before."""
    one, two, three, five = (np.uint64(x) for x in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x27D4EB2F165667C5))
    turn, bits = np.uint64(23), np.uint64(64)
    h = (seed.astype(np.int64).view(np.uint64) + five + np.uint64(4)) ^ (v.astype(np.int64).view(np.uint64) & np.uint64(0xFFFFFFFF)) * one
    h = (h << turn | h >> bits - turn) * two + three
    h = (h ^ h >> np.uint64(33)) * two
    h = (h ^ h >> np.uint64(29)) * three
    return h ^ h >> np.uint64(32)


def xxhash_long(v: np.ndarray, seed: np.ndarray | int = 42) -> np.ndarray:
    """What ``xxhash64`` makes of a long column, alone or from the hash of the columns before."""
    one, two, three, four, five = (np.uint64(x) for x in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))
    turn = lambda x, k: x << np.uint64(k) | x >> np.uint64(64 - k)
    h = np.asarray(seed).astype(np.int64).view(np.uint64) + (five + np.uint64(8))
    h = turn(h ^ turn(v.astype(np.int64).view(np.uint64) * two, 31) * one, 27) * one + four
    h = (h ^ h >> np.uint64(33)) * two
    h = (h ^ h >> np.uint64(29)) * three
    return (h ^ h >> np.uint64(32)).view(np.int64)


def wide(v: Column, p: int) -> Column:
    return F.pmod(F.xxhash64(v), F.lit(p)).cast("int")


def unit(v: Column) -> Column:
    """The same step as a number in [0, 1)."""
    return ((F.pmod(v, F.lit(PRIME)) * F.lit(FACTOR).cast("long") + F.lit(ADDEND)) % F.lit(RANGE)) / F.lit(float(RANGE))


def sql_vertex_hash(v: str, p: int) -> str:
    return f"((((({v}) % {PRIME}) * {FACTOR} + {ADDEND}) % {RANGE}) // 65536 % {p})::int"


def sql_pair_hash(a: str, b: str, p: int) -> str:
    return sql_vertex_hash(f"(({a}) % {PRIME}) * 31 + ({b}) % {PRIME}", p)


def sql_unit(v: str) -> str:
    return f"(((({v}) % {PRIME}) * {FACTOR} + {ADDEND}) % {RANGE}) / {RANGE}.0::double"
