"""Portable randomness: hashes of (seed, tag, id), equal in every engine and for every partitioning."""

from __future__ import annotations

import hashlib

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Uniform numbers come from 13 hexadecimal digits, that is 52 bits.
SCALE = float(1 << 52)


def unit_sql(key: str, first: int = 1, engine: str = "spark") -> str:
    """SQL for a number in [0, 1) from the md5 of ``key`` (a SQL string expression)."""
    digits = f"substr(md5({key}), {first}, 13)"
    whole = f"CAST(conv({digits}, 16, 10) AS BIGINT)" if engine == "spark" else f"CAST('0x' || {digits} AS BIGINT)"
    return f"(CAST({whole} AS DOUBLE) / {SCALE!r})"


def key_sql(seed: int, tag: str, column: str) -> str:
    return f"concat('{seed}:{tag}:', CAST({column} AS STRING))" if not column.startswith("concat") else f"concat('{seed}:{tag}:', {column})"


def unit(seed: int, tag: str, column: str) -> Column:
    return F.expr(unit_sql(key_sql(seed, tag, column)))


def unit_value(seed: int, tag: str, value: object) -> float:
    return int(hashlib.md5(f"{seed}:{tag}:{value}".encode()).hexdigest()[:13], 16) / SCALE


def part_of(seed: int, tag: str, column: str, parts: int) -> Column:
    """One of ``parts`` equal shares, by hash: the same in every engine."""
    return F.floor(unit(seed, tag, column) * parts).cast("int") if parts > 1 else F.lit(0)


def parts_of(seed: int, tag: str, ids: np.ndarray, parts: int) -> np.ndarray:
    """The same shares for ids in this process."""
    return np.array([int(unit_value(seed, tag, int(i)) * parts) for i in ids], int)


def draw(vertices: DataFrame, m: int, seed: int, tag: str, column: str = "v") -> DataFrame:
    """A uniform sample of ``m`` rows without replacement: those of the least hash, with their ``u``."""
    return vertices.withColumn("u", unit(seed, tag, column)).orderBy("u", column).limit(m)


def ranked(vertices: DataFrame, seed: int, tag: str, column: str = "v", parts: int = 4096) -> DataFrame:
    """Adds ``r``, the place of each row by ascending hash from 1 on, without a task that holds all rows: places are counted inside each of ``parts`` ranges of the hash."""
    cut = vertices.withColumn("u_hash", unit(seed, tag, column)).withColumn("part", F.floor(F.col("u_hash") * parts).cast("int"))
    sizes = cut.groupBy("part").agg(F.count("*").alias("size"))
    before = sizes.select("part", (F.sum("size").over(Window.orderBy("part")) - F.col("size")).alias("before"))  # one row a range
    place = F.row_number().over(Window.partitionBy("part").orderBy("u_hash", column))
    return cut.join(F.broadcast(before), "part").select(*vertices.columns, (place + F.col("before")).alias("r"))


def draw_values(values: list[int], m: int, seed: int, tag: str) -> list[int]:
    """The same sample as :func:`draw`, of values on the driver."""
    return sorted(values, key=lambda v: (unit_value(seed, tag, v), v))[:m]


def normal_sql(key: str, engine: str = "spark") -> str:
    """SQL for a standard normal number from the md5 of ``key``."""
    u = f"(1 - {unit_sql(key, 1, engine)})"
    w = unit_sql(key, 14, engine)
    return f"(sqrt(-2 * ln({u})) * cos(2 * pi() * {w}))"


def key_normals(name: str, rows: np.ndarray, cols: np.ndarray) -> np.ndarray:
    """The numbers of :func:`normal_sql` for the keys ``name:row:col`` (rows x cols), in this process."""
    ends = [f":{c}".encode() for c in cols]
    digests = b"".join(hashlib.md5(first + end).digest() for first in (f"{name}:{r}".encode() for r in rows) for end in ends)
    high, low = np.frombuffer(digests, ">u8").astype(np.uint64).reshape(len(rows), len(cols), 2).transpose(2, 0, 1)
    u = (high >> np.uint64(12)).astype(float) / 2.0**52
    w = (((high & np.uint64(0xFFF)) << np.uint64(40)) | (low >> np.uint64(24))).astype(float) / 2.0**52
    return np.sqrt(-2 * np.log(1 - u)) * np.cos(2 * np.pi * w)


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def hash_normals(rows: np.ndarray, seed: int, replicate: int) -> np.ndarray:
    """One standard normal number per row id, the same wherever the row is."""
    with np.errstate(over="ignore"):
        base = _mix(rows.astype(np.int64).view(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64((seed * 1_000_003 + replicate * 2 + 1) % (1 << 64)))
        u, w = _mix(base + np.uint64(0x9E3779B97F4A7C15)), _mix(base + np.uint64(0x3C6EF372FE94F82A))
    u, w = ((x >> np.uint64(11)).astype(float) * 2.0**-53 for x in (u, w))
    return np.sqrt(-2 * np.log1p(-u)) * np.cos(2 * np.pi * w)
