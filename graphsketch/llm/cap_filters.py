"""Embedding near-dedup by spherical-cap filters.

Filters are directions on the sphere; a vector belongs to all filters whose
inner product with it reaches a height.  Directions come from random product
codes: after a random rotation the coordinates are cut into blocks, each block
has its own few random codewords, and every combination is a direction.  The
filters of a vector are then listed without looking at each direction: a
partial combination is left as soon as the best possible rest cannot lift it to
the height.  Vectors that share a filter are compared in double precision.

The height falls out of the number of vectors, so that a filter holds ``bucket``
vectors or some multiple of it, and the number of independent codes out of the
wanted chance of missing a pair at the threshold.  Where filters would compare no
fewer pairs (few vectors or few dimensions), one filter holds all vectors and the
result is exact.

Two passes.  The first writes beside each filter of a vector only a short sketch,
the signs of random projections, and keeps the memberships whose sketch comes
close enough to another one's; the limit is the binomial tail, so that a pair at
the threshold fails it as rarely as it misses all filters.  The second brings the
whole vectors to the memberships that are left, which are few where few vectors
have neighbours.

Equal vectors are one class and enter once.  A pair of classes in several filters
counts in the least one only, so tasks return sums per class and spanning links,
never pairs; a filter that holds too many vectors is cut into parts that meet
pair by pair in tasks of their own.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from graphsketch.llm.simhash import unite
from graphsketch.operators.components import components
from graphsketch.plans.durable import materialize

THRESHOLD = 0.9
BUCKET = 48
MISS = 1e-6
PART_ROWS = 4096
CODES = 4
BLOCKS = 2
#: Codes that a plan has at most.
MOST_CODES = 512
#: What writing and reading one membership costs, in multiplications.
WRITE_COST = 16_384
SKETCH_BITS = 192


@dataclass(frozen=True)
class Plan:
    """Height of the caps and codewords per block."""

    height: float
    words: int
    codes: int = CODES
    blocks: int = BLOCKS
    seed: int = 0


def cap_share(height: float, dim: int) -> float:
    """Share of the unit sphere whose inner product with a direction reaches ``height``."""
    angle = np.linspace(0, math.pi, 20_001)
    low = np.linspace(0, math.acos(min(1.0, max(-1.0, height))), 20_001)
    return float(np.trapezoid(np.sin(low) ** (dim - 2), low) / np.trapezoid(np.sin(angle) ** (dim - 2), angle))


def cap_height(share: float, dim: int) -> float:
    """Height of the cap that holds ``share`` of the unit sphere."""
    lo, hi = 0.0, 1.0
    for _ in range(50):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if cap_share(mid, dim) > share else (lo, mid)
    return lo


def miss_of_one_code(height: float, dim: int, words: int, threshold: float, trials: int, seed: int = 0) -> float:
    """Upper bound (three standard errors) on the chance that a pair at ``threshold`` shares no filter of one code.

    The pair is turned and the codewords drawn as in ``ProductCodes``; of a
    codeword only the part in the plane of the pair's two blocks matters.
    """
    rng = np.random.default_rng([seed, dim, words])
    need, missed = height * math.sqrt(BLOCKS), 0
    cuts = [len(c) for c in np.array_split(np.arange(dim), BLOCKS)]
    step = max(1, 1_000_000 // words)
    for at in range(0, trials, step):
        n = min(step, trials - at)
        a, b = rng.standard_normal((2, n, dim))
        a /= np.linalg.norm(a, axis=1, keepdims=True)
        b -= (a * b).sum(axis=1, keepdims=True) * a
        b = threshold * a + math.sqrt(1 - threshold * threshold) * b / np.linalg.norm(b, axis=1, keepdims=True)
        inner = []
        for lo, width in zip(np.cumsum([0, *cuts]), cuts, strict=False):
            p, q = a[:, lo : lo + width], b[:, lo : lo + width]
            long = np.linalg.norm(p, axis=1)
            along = (p * q).sum(axis=1) / long
            across = np.sqrt(np.maximum(0, (q * q).sum(axis=1) - along * along))
            x, y = rng.standard_normal((2, n, words))
            norm = np.sqrt(x * x + y * y + (rng.chisquare(width - 2, (n, words)) if width > 2 else 0))
            x, y = x / norm, y / norm
            inner.append((long[:, None] * x, along[:, None] * x + across[:, None] * y))
        (p1, q1), (p2, q2) = inner
        open1 = (p1 + p2.max(axis=1)[:, None] >= need) & (q1 + q2.max(axis=1)[:, None] >= need)
        open2 = (p2 + p1.max(axis=1)[:, None] >= need) & (q2 + q1.max(axis=1)[:, None] >= need)
        for i in range(n):
            u, v = np.flatnonzero(open1[i]), np.flatnonzero(open2[i])
            both = (p1[i, u][:, None] + p2[i, v] >= need) & (q1[i, u][:, None] + q2[i, v] >= need)
            missed += not both.any()
    rate = (missed + 1) / (trials + 2)
    return min(1.0, rate + 3 * math.sqrt(rate * (1 - rate) / trials))


def plan_filters(n: int, dim: int, threshold: float = THRESHOLD, bucket: int = BUCKET, miss: float = MISS, seed: int = 0) -> Plan | None:
    """Height, codewords and number of codes for ``n`` vectors; None for comparing all of them.

    All are compared where they fit one task, in fewer than four dimensions, and
    where no filters would compare fewer pairs.  A cap's share is exact, and codes are independent of each other, so ``miss``
    is met once the bound for one code to the power of their number is below it.
    Shares from ``bucket / n`` up and codes of several sizes are tried; the
    choice is the cheapest per vector, in multiplications.
    """
    if n <= PART_ROWS or dim < 2 * BLOCKS or not 0 < threshold < 1:
        return None
    best, chosen, share = math.inf, None, bucket / n
    while share < 0.05:
        height = cap_height(share, dim)
        # a cap narrower than half the pair's angle cannot hold both of its ends
        if height < math.sqrt((1 + threshold) / 2):
            for per_code in (1, 2, 4, 8):
                words = max(2, math.ceil(math.sqrt(per_code / share)))
                lost = miss_of_one_code(height, dim, words, threshold, 400, seed)
                codes = math.ceil(math.log(miss) / math.log(lost)) if lost < 1 else 1 << 30
                cost = codes * (dim * dim + dim * words + words * words * share * (n * share * dim / 2 + WRITE_COST))
                if codes <= MOST_CODES and codes * (words * share) ** 2 < 1 and cost < best:
                    best, chosen = cost, (height, words)
        share *= 2
    if chosen is None:
        return None
    height, words = chosen
    lost = miss_of_one_code(height, dim, words, threshold, 6000, seed + 1)
    return Plan(height, words, math.ceil(math.log(miss) / math.log(lost)), seed=seed)


class ProductCodes:
    """The filters of a plan over vectors of one dimension."""

    def __init__(self, dim: int, plan: Plan):
        rng = np.random.default_rng([plan.seed, dim])
        self.plan, self.blocks = plan, min(plan.blocks, dim)
        self.codes = []
        for _ in range(plan.codes):
            turn = np.linalg.qr(rng.standard_normal((dim, dim)))[0]
            words = []
            for cols in np.array_split(np.arange(dim), self.blocks):
                w = rng.standard_normal((plan.words, len(cols)))
                words.append((cols, w / np.linalg.norm(w, axis=1, keepdims=True)))
            self.codes.append((turn, words))

    def listed(self, unit: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(row, filter) of all filters whose height the unit vectors reach, sorted."""
        need = self.plan.height * math.sqrt(self.blocks)
        rows, found = [], []
        for number, (turn, words) in enumerate(self.codes):
            turned = unit @ turn
            inner = [turned[:, cols] @ w.T for cols, w in words]
            best = [x.max(axis=1) for x in inner]
            rest = [sum(best[i + 1 :], np.zeros(len(unit))) for i in range(len(best))]
            row, code, score = np.arange(len(unit)), np.full(len(unit), number, np.int64), np.zeros(len(unit))
            for i, x in enumerate(inner):
                total = score[:, None] + x[row]
                at, word = np.nonzero(total + rest[i][row][:, None] >= need)
                row, code, score = row[at], code[at] * self.plan.words + word, total[at, word]
            rows.append(row)
            found.append(code)
        row, code = np.concatenate(rows), np.concatenate(found)
        order = np.lexsort((code, row))
        return row[order], code[order]


def bucket_links(unit: np.ndarray, lists: list[np.ndarray], copies: np.ndarray, side: np.ndarray, cross: bool, threshold: float) -> tuple[np.ndarray, np.ndarray]:
    """Per vector of one bucket: linked copies that count here, and the first of its linked set.

    ``lists`` holds each vector's filters below this one; with ``cross`` only
    pairs of different sides meet.
    """
    n = len(unit)
    links, parent = np.zeros(n, np.int64), np.arange(n)
    width = max(1, max(len(x) for x in lists))
    mine, theirs = np.full((n, width), -1, np.int64), np.full((n, width), -2, np.int64)
    for i, x in enumerate(lists):
        mine[i, : len(x)] = theirs[i, : len(x)] = x
    a, b = (np.flatnonzero(side == 0), np.flatnonzero(side == 1)) if cross else (np.arange(n), np.arange(n))
    for at in range(0, len(a), 512):
        rows = a[at : at + 512]
        i, j = np.nonzero(unit[rows] @ unit[b].T >= threshold)
        i, j = rows[i], b[j]
        if not cross:
            i, j = i[i < j], j[i < j]
        unite(parent, i, j)
        for lo in range(0, len(i), 200_000):
            p, q = i[lo : lo + 200_000], j[lo : lo + 200_000]
            for c in range(width):  # pairs that share a lesser filter are counted there
                if not len(p):
                    break
                apart = ~(theirs[q] == mine[p, c][:, None]).any(axis=1)
                p, q = p[apart], q[apart]
            np.add.at(links, p, copies[q])
            np.add.at(links, q, copies[p])
    return links, parent


def sketch_limit(threshold: float, miss: float = MISS, bits: int = SKETCH_BITS) -> int:
    """Least number of differing signs that a pair at the threshold exceeds with a chance of at most ``miss``."""
    p, left = math.acos(min(1.0, threshold)) / math.pi, 1.0
    for k in range(bits + 1):
        left -= math.comb(bits, k) * p**k * (1 - p) ** (bits - k)
        if left <= miss:
            return k
    return bits


def partnered(signs: np.ndarray, side: np.ndarray, cross: bool, limit: int) -> np.ndarray:
    """Which rows of +-1 signs have another one (of the other side with ``cross``) within ``limit`` differences."""
    a, b = (np.flatnonzero(side == 0), np.flatnonzero(side == 1)) if cross else (np.arange(len(signs)),) * 2
    least, out = signs.shape[1] - 2 * limit, np.zeros(len(signs), np.int64)
    for at in range(0, len(a), 512):
        near = signs[a[at : at + 512]] @ signs[b].T >= least
        out[a[at : at + 512]] += near.sum(axis=1)
        if cross:
            out[b] += near.sum(axis=0)
    return out > (0 if cross else 1)  # each row is within reach of itself


def unit_rows(x: np.ndarray) -> np.ndarray:
    wide = x.astype(np.float64)
    wide /= np.abs(wide).max(axis=1, keepdims=True)
    return wide / np.linalg.norm(wide, axis=1, keepdims=True)


def in_parts(placed: DataFrame, part_rows: int) -> DataFrame:
    """Rows by filter, ready to be compared: filters above ``part_rows`` are cut, and each pair of parts meets once.

    First come the columns ``dim, cap, lo, hi, side``, then the others of ``placed``.
    """
    # only the few filters that are cut have a row, so the vectors need not be dealt once more for the join
    counts = placed.groupBy("dim", "cap").agg(F.count("*").alias("n")).where(F.col("n") > part_rows)
    counts = materialize(counts.select("dim", "cap", F.ceil(F.col("n") / part_rows).cast("int").alias("parts")), "caps-cut")
    rest = [c for c in placed.columns if c not in ("dim", "cap")]
    return (
        placed.join(counts, ["dim", "cap"], "left")
        .withColumn("parts", F.coalesce("parts", F.lit(1)))
        .withColumn("part", F.pmod(F.xxhash64("id", "cap"), F.col("parts")).cast("int"))
        .withColumn("other", F.explode(F.expr("sequence(0, parts - 1)")))
        .select("dim", "cap", F.least("part", "other").alias("lo"), F.greatest("part", "other").alias("hi"), (F.col("part") > F.col("other")).cast("int").alias("side"), *rest)
        .repartition("dim", "cap", "lo", "hi")
        .sortWithinPartitions("dim", "cap", "lo", "hi")
    )


def whole_groups(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[tuple, pa.Table]]:
    """Groups of two rows or more with equal first four columns, from sorted batches."""
    held: list[pa.RecordBatch] = []
    at = None
    for batch in batches:
        keys = np.stack([batch.column(i).to_numpy(zero_copy_only=False).astype(np.int64) for i in range(4)], axis=1)
        if not len(keys):
            continue
        cuts = np.r_[0, np.flatnonzero((keys[1:] != keys[:-1]).any(axis=1)) + 1, len(keys)]
        for lo, hi in zip(cuts, cuts[1:], strict=False):
            key = tuple(keys[lo])
            if key != at and held:
                if sum(b.num_rows for b in held) > 1:
                    yield at, pa.Table.from_batches(held).combine_chunks()
                held = []
            at = key
            held.append(batch.slice(lo, hi - lo))
    if held and sum(b.num_rows for b in held) > 1:
        yield at, pa.Table.from_batches(held).combine_chunks()


def vectors_of(column: pa.ChunkedArray | pa.Array) -> np.ndarray:
    flat = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    return flat.flatten().to_numpy(zero_copy_only=False).reshape(len(flat), -1)


def memberships(classes: DataFrame, plan_for: dict[int, Plan | None], threshold: float, part_rows: int, miss: float = MISS) -> DataFrame:
    """``(dim, cap, id)``: the filters of each class in which another one's sketch comes near its own; filter 0 where there is no plan."""
    limit = sketch_limit(threshold, miss)

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coded: dict[int, tuple[ProductCodes, np.ndarray]] = {}
        for whole in batches:
            for at in range(0, whole.num_rows, 2048):
                batch = whole.slice(at, 2048)
                ids, sizes = batch.column(0).to_numpy(zero_copy_only=False), batch.column(1).value_lengths().to_numpy(zero_copy_only=False)
                for dim in map(int, np.unique(sizes)):
                    pick = np.flatnonzero(sizes == dim)
                    if dim not in coded:
                        coded[dim] = ProductCodes(dim, plan_for[dim]), np.random.default_rng([plan_for[dim].seed, dim, SKETCH_BITS]).standard_normal((dim, SKETCH_BITS))
                    codes, directions = coded[dim]
                    unit = unit_rows(vectors_of(batch.column(1).take(pa.array(pick))))
                    row, found = codes.listed(unit)
                    signs = np.packbits(unit @ directions >= 0, axis=1)
                    sketch = np.array([x.tobytes() for x in signs], object)
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(row), dim, np.int32)), pa.array(found), pa.array(ids[pick][row]), pa.array(sketch[row], pa.binary())], ["dim", "cap", "id", "sketch"])

    def near(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for key, rows in whole_groups(batches):
            raw = np.frombuffer(b"".join(rows.column("sketch").to_pylist()), np.uint8).reshape(rows.num_rows, -1)
            signs = np.unpackbits(raw, axis=1).astype(np.float32) * 2 - 1
            hit = np.flatnonzero(partnered(signs, rows.column("side").to_numpy(), key[2] != key[3], limit))
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(hit), key[0], np.int32)), pa.array(np.full(len(hit), key[1], np.int64)), pa.array(rows.column("id").to_numpy()[hit])], ["dim", "cap", "id"])

    planned = [d for d, plan in plan_for.items() if plan is not None]
    size = F.size("x")
    found = classes.where(~size.isin(planned)).select(size.alias("dim"), F.lit(0).cast("long").alias("cap"), "id")
    if planned:
        placed = materialize(classes.where(size.isin(planned)).select("id", "x").mapInArrow(place, "dim int, cap long, id long, sketch binary"), "caps")
        # a class in several parts of a filter may be found more than once
        found = found.unionAll(in_parts(placed, part_rows).mapInArrow(near, "dim int, cap long, id long").distinct())
    return found


def filter_links(classes: DataFrame, plan_for: dict[int, Plan | None], threshold: float, part_rows: int, miss: float = MISS) -> DataFrame:
    """``(id, links, other)`` per class and filter, from ``classes (id, copies, x)``."""
    member = materialize(memberships(classes, plan_for, threshold, part_rows, miss), "caps-near")
    # beside each filter the class's lesser ones: those where a pair may have been counted
    lists = member.groupBy("id").agg(F.first("dim").alias("dim"), F.sort_array(F.collect_list("cap")).alias("caps"))
    whole = lists.join(classes.select("id", "copies", "x"), "id").select("dim", "id", "copies", "x", "caps", F.posexplode("caps").alias("at", "cap"))
    met = in_parts(materialize(whole.select("dim", "cap", "id", "copies", "x", F.expr("slice(caps, 1, at)").alias("lesser")), "caps-vectors"), part_rows)

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for key, rows in whole_groups(batches):
            ids, copies = rows.column("id").to_numpy(), rows.column("copies").to_numpy()
            lesser = rows.column("lesser").combine_chunks()
            flat, ends = lesser.flatten().to_numpy(zero_copy_only=False), lesser.value_lengths().to_numpy(zero_copy_only=False).cumsum()
            lists = np.split(flat, ends[:-1])
            links, parent = bucket_links(unit_rows(vectors_of(rows.column("x"))), lists, copies, rows.column("side").to_numpy(), key[2] != key[3], threshold)
            hit = np.flatnonzero((links > 0) | (parent != np.arange(len(ids))))
            yield pa.RecordBatch.from_arrays([pa.array(ids[hit]), pa.array(links[hit]), pa.array(ids[parent[hit]])], ["id", "links", "other"])

    return met.mapInArrow(compare, "id long, links long, other long")


def near_duplicates(vectors: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", threshold: float = THRESHOLD, bucket: int = BUCKET, miss: float = MISS, part_rows: int = PART_ROWS, seed: int = 0) -> DataFrame:
    """``(vec_id, n_links, component_id, kept)``, one row per row of ``vectors``.

    ``n_links`` counts the other vectors at cosine ``threshold`` or above, copies
    one by one; rows that repeat both id and vector are one vector and get equal
    results.  Rows that share an id but not a vector are different vectors: each
    has its own links and component, and one counts as another's neighbour.  Null, empty and zero vectors, and those with null or non-finite
    components, link with nothing, nor do vectors of different lengths.  A row
    without id links with nothing; its component_id is null and it is not kept.
    An empty table gives no rows; further columns are ignored.
    """
    element = vectors.schema[vector_col].dataType
    kind = "float" if isinstance(element, T.ArrayType) and isinstance(element.elementType, T.FloatType) else "double"
    x = F.col(f"`{vector_col}`").cast(f"array<{kind}>")
    rows = vectors.select(F.col(f"`{id_col}`").cast("long").alias("vec_id"), x.alias("x"))
    sound = F.expr("vec_id IS NOT NULL AND x IS NOT NULL AND size(x) > 0 AND NOT exists(x, c -> c IS NULL OR isnan(c) OR abs(c) = double('infinity')) AND exists(x, c -> c <> 0)")
    rows = rows.withColumn("x", F.when(F.coalesce(sound, F.lit(False)), F.col("x")))
    grouped = rows.where("x IS NOT NULL").select("x", "vec_id").distinct().groupBy("x").agg(F.min("vec_id").alias("least"), F.count("*").alias("copies"))
    # numbered once and written: an id may name several vectors
    classes = materialize(grouped.select(F.monotonically_increasing_id().alias("id"), "x", "least", "copies"), "vector-classes")
    dims = {r["d"]: r["n"] for r in classes.groupBy(F.size("x").alias("d")).agg(F.count("*").alias("n")).collect()}
    plans = {d: plan_filters(n, d, threshold, bucket, miss, seed) for d, n in dims.items()}
    linked = materialize(filter_links(classes, plans, threshold, part_rows, miss), "vector-links")
    sums = linked.groupBy("id").agg(F.sum("links").alias("links"))
    groups = components(linked.select(F.col("id").alias("u"), F.col("other").alias("v"))).withColumnRenamed("v", "id")
    least = groups.join(classes.select("id", "least"), "id").groupBy("component").agg(F.min("least").alias("component_id"))
    groups = groups.join(least, "component").select("id", "component_id")
    home = classes.join(sums, "id", "left").join(groups, "id", "left").select("x", (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.coalesce("component_id", "least").alias("component_id"))
    home = materialize(home.withColumnRenamed("x", "home_x"), "vector-home")
    out = rows.join(home, F.col("x") == F.col("home_x"), "left").select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), F.coalesce("component_id", "vec_id").alias("component_id"))
    return out.withColumn("kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(False)))
