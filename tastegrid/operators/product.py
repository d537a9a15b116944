"""Pairs of items by products of blocks, for matrices where nearly every pair shares a user.

There an expansion by users makes as many emissions for a pair as it has shared users. Here items are dealt to blocks, each pair of
blocks meets in one task, and the task multiplies them: columns that many items of both blocks have by a dense product, the others
entry by entry, so a pair costs a cell. What is shuffled is each block once for each other block, never a pair. Counts are exact;
dot products are sums of doubles in another order. A task holds two blocks and BLOCK_ITEMS squared cells at most.

Keys may have any type; strings become dense numbers in their own order and come back in the result."""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..plans.staging import staged
from .passes import Prepared, decode_ids, ordered_codes

#: Items of a block, at most; of a block where more blocks are wanted for the sake of tasks, at least.
BLOCK_ITEMS, LEAST_ITEMS, LEAST_BLOCKS = 6_000, 256, 6
#: Share of the cells that a user's items fill from which a dense product is cheaper than going through them.
DENSE_SHARE = 0.004
#: Columns of a dense product, entries handled and rows yielded at a time.
COLUMNS, ENTRIES, YIELDED = 2_048, 4_000_000, 200_000
#: What ranks a pair, over (dot, cooc, n_i, n_j), for measures whose best pairs can be told apart within a task.
SCORES: dict[str, Callable] = {
    "jaccard": lambda d, c, a, b: c / (a + b - c), "common_neighbors": lambda d, c, a, b: c, "cosine_binary": lambda d, c, a, b: c / np.sqrt(a * b),
    "cosine": lambda d, c, a, b: d, "pearson": lambda d, c, a, b: d,
}


class Side:
    """A block: ids and norms of its items, and its entries (own item's place, user, value) in the order of items."""

    def __init__(self, ids: np.ndarray, norms: np.ndarray, lengths: np.ndarray, users: np.ndarray, values: np.ndarray | None) -> None:
        self.ids, self.norms, self.users, self.values = ids, norms, users, values
        self.place = np.repeat(np.arange(len(ids)), lengths)

    @staticmethod
    def of(rows: pa.Table, binary: bool) -> Side:
        rows = rows.sort_by("item")
        lists = rows["users"].combine_chunks()
        values = None if binary else rows["values"].combine_chunks().flatten().to_numpy(zero_copy_only=False)
        lengths = np.diff(lists.offsets.to_numpy())
        return Side(rows["item"].to_numpy(), rows["norm"].to_numpy(), lengths, lists.flatten().to_numpy(), values)

    def dense(self, column: np.ndarray, width: int, rows: slice, values: bool) -> np.ndarray:
        """Rows by columns; column: of each entry its column, or one outside of width."""
        lo, hi = np.searchsorted(self.place, [rows.start, rows.stop])
        own = column[lo:hi]
        some = (own >= 0) & (own < width)
        out = np.zeros((rows.stop - rows.start, width), dtype=np.float64 if values else np.float32)
        out[self.place[lo:hi][some] - rows.start, own[some]] = self.values[lo:hi][some] if values else 1
        return out


class Product:
    """Counts (and dot products) of all pairs between two blocks, some rows of the first at a time."""

    def __init__(self, a: Side, b: Side) -> None:
        self.a, self.b = a, b
        self.binary = a.values is None
        every, at = np.unique(a.users if a is b else np.concatenate([a.users, b.users]), return_inverse=True)
        ua, ub = (at, at) if a is b else (at[: len(a.users)], at[len(a.users) :])
        fa, fb = np.bincount(ua, minlength=len(every)), np.bincount(ub, minlength=len(every))
        work = fa.astype(np.float64) * fb
        dense = np.nonzero(work > DENSE_SHARE * len(a.ids) * len(b.ids))[0]
        self.width = len(dense)
        column = np.full(len(every), -1)
        column[dense] = np.arange(len(dense))
        self.ca, self.cb = column[ua], column[ub]
        rare = (work > 0) & (column < 0)
        self.some = np.nonzero(rare[ua])[0]  # entries of a that are gone through, in the order of rows
        self.rare_user = ua[self.some]
        other = np.nonzero(rare[ub])[0]
        self.other = other[np.argsort(ub[other], kind="stable")]
        self.starts = np.concatenate([[0], np.cumsum(np.bincount(ub[other], minlength=len(every)))])

    def rows(self, part: slice) -> tuple[np.ndarray, np.ndarray]:
        """(dot, cooc) of these rows; where values are binary, both are the same."""
        n, m = part.stop - part.start, len(self.b.ids)
        cooc = np.zeros((n, m), dtype=np.float32)
        dot = cooc if self.binary else np.zeros((n, m), dtype=np.float64)
        for at in range(0, self.width, COLUMNS):
            width = min(COLUMNS, self.width - at)
            for out, values in ((cooc, False), *(() if self.binary else ((dot, True),))):
                out += self.a.dense(self.ca - at, width, part, values) @ self.b.dense(self.cb - at, width, slice(0, m), values).T
        lo, hi = np.searchsorted(self.a.place[self.some], [part.start, part.stop])
        mine, user = self.some[lo:hi], self.rare_user[lo:hi]
        ends = np.cumsum(self.starts[user + 1] - self.starts[user])
        at = 0
        while at < len(mine):
            to = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + ENTRIES, "right")))
            counts = self.starts[user[at:to] + 1] - self.starts[user[at:to]]
            first = np.repeat(self.starts[user[at:to]] - np.cumsum(counts) + counts, counts)
            theirs = self.other[first + np.arange(len(first))]
            own = np.repeat(mine[at:to], counts)
            flat = (self.a.place[own] - part.start) * m + self.b.place[theirs]
            np.add.at(cooc.reshape(-1), flat, np.float32(1))
            if not self.binary:
                np.add.at(dot.reshape(-1), flat, self.a.values[own] * self.b.values[theirs])
            at = to
        return dot, cooc


def _best_of(score: np.ndarray, ids: np.ndarray, k: int) -> np.ndarray:
    """Places of the k best of each row (by rounded score, then id; -inf is none), as a mask."""
    if score.shape[1] <= k:
        return score > -np.inf
    kth = np.partition(score, score.shape[1] - k, axis=1)[:, score.shape[1] - k]
    found = (score >= (kth - 2e-9)[:, None]) & (score > -np.inf)
    for r in np.nonzero(found.sum(1) > 2 * k)[0]:  # many that are as good
        at = np.nonzero(found[r])[0]
        keep = at[np.lexsort((ids[at], -np.round(score[r, at], 9)))[:k]]
        found[r] = False
        found[r, keep] = True
    return found


def _pair_rows(a: Side, b: Side, part: slice, mask: np.ndarray, dot: np.ndarray, cooc: np.ndarray) -> Iterator[pa.RecordBatch]:
    r, c = np.nonzero(mask)
    for at in range(0, len(r), YIELDED):
        x, y = r[at : at + YIELDED], c[at : at + YIELDED]
        i, j, p, q = a.ids[x + part.start], b.ids[y], a.norms[x + part.start], b.norms[y]
        turn = i > j
        d = dot[x, y].astype(np.float64)
        columns = [np.where(turn, j, i), np.where(turn, i, j), cooc[x, y].astype(np.int64), pa.array(d, mask=np.isnan(d)), np.where(turn, q, p), np.where(turn, p, q)]
        yield pa.RecordBatch.from_arrays([pa.array(x) if isinstance(x, np.ndarray) else x for x in columns], names=["item_i", "item_j", "cooc", "dot", "n_i", "n_j"])


def _every_pair(a: Side, b: Side, best: int | None, score: Callable | None, least: float | None) -> Iterator[pa.RecordBatch]:
    made = Product(a, b)
    step = max(1, 4_000_000 // max(1, len(b.ids)))
    parts = [slice(k, min(k + step, len(a.ids))) for k in range(0, len(a.ids), step)]
    if best is None:
        for part in parts:
            dot, cooc = made.rows(part)
            mask = cooc > 0
            if a is b:
                mask &= a.ids[part][:, None] < b.ids[None, :]
            if least is not None:
                with np.errstate(all="ignore"):
                    mask &= ~(score(dot.astype(np.float64), cooc.astype(np.float64), a.norms[part][:, None], b.norms[None, :]) < least - 1e-9)
            yield from _pair_rows(a, b, part, mask, dot, cooc)
        return
    dot, cooc = made.rows(slice(0, len(a.ids)))
    found = np.zeros(cooc.shape, dtype=bool)

    def scored(part: slice, other: slice) -> np.ndarray:
        c = cooc[part, other].astype(np.float64)
        with np.errstate(all="ignore"):
            s = score(dot[part, other].astype(np.float64), c, a.norms[part][:, None], b.norms[other][None, :])
        out = (c > 0) & ~np.isnan(s)
        if a is b:
            out &= a.ids[part][:, None] != b.ids[other][None, :]
        return np.where(out, s, -np.inf)

    whole = slice(0, len(a.ids)), slice(0, len(b.ids))
    for part in parts:
        found[part] |= _best_of(scored(part, whole[1]), b.ids, best)
    if a is not b:
        step = max(1, 4_000_000 // max(1, len(a.ids)))
        for other in [slice(k, min(k + step, len(b.ids))) for k in range(0, len(b.ids), step)]:
            found[:, other] |= _best_of(np.ascontiguousarray(scored(whole[0], other).T), a.ids, best).T
    else:
        found |= found.T
        found &= a.ids[:, None] < b.ids[None, :]
    yield from _pair_rows(a, b, whole[0], found, dot, cooc)


def _sums_over(a: Side, b: Side) -> Iterator[pa.RecordBatch]:
    """(item, user, score): for each item of a the counts of shared users with the items of b, summed over what those have; and
    for the items of b those with a."""
    for mine, other in ((a, b),) if a is b else ((a, b), (b, a)):
        made = Product(mine, other)
        every, at = np.unique(other.users, return_inverse=True)
        step = max(1, 4_000_000 // max(1, len(other.ids)))
        for k in range(0, len(mine.ids), step):
            part = slice(k, min(k + step, len(mine.ids)))
            _, cooc = made.rows(part)
            for c in range(0, len(every), COLUMNS):
                width = min(COLUMNS, len(every) - c)
                total = cooc.astype(np.float64) @ other.dense(at - c, width, slice(0, len(other.ids)), False)
                x, y = np.nonzero(total)
                yield pa.RecordBatch.from_arrays([pa.array(mine.ids[x + k]), pa.array(every[y + c]), pa.array(total[x, y].astype(np.int64))], names=["item", "user", "score"])


def _grouped(run: Callable[[Side, Side], Iterator[pa.RecordBatch]], binary: bool):
    """Batches in the order of pairs of blocks, a pair at a time."""

    def close(held: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = pa.Table.from_batches(held)
        sides = [rows.filter(pa.compute.equal(rows["side"], k)) for k in (0, 1)]
        a = Side.of(sides[0], binary) if sides[0].num_rows else None
        b = a if rows["lone"][0].as_py() else Side.of(sides[1], binary) if sides[1].num_rows else None
        if a is not None and b is not None:
            yield from run(a, b)

    def over(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import pyarrow.compute  # noqa: F401

        held, now = [], None
        for batch in batches:
            pair = batch.column(0).to_numpy()
            cuts = [0, *(np.nonzero(np.diff(pair))[0] + 1).tolist(), len(pair)]
            for lo, hi in zip(cuts[:-1], cuts[1:]):
                if hi > lo:
                    if held and pair[lo] != now:
                        yield from close(held)
                        held = []
                    now = pair[lo]
                    held.append(batch.slice(lo, hi - lo))
        if held:
            yield from close(held)

    return over


def _numbers(rows: DataFrame, column: str) -> tuple[DataFrame, DataFrame | None]:
    """rows with a column of numbers; the codes, if it had none."""
    if isinstance(rows.schema[column].dataType, T.IntegralType):
        return rows.withColumn(column, F.col(column).cast("long")), None
    codes = ordered_codes(rows.select(F.col(column).alias("key")).filter("key IS NOT NULL"))
    return rows.join(codes, F.col(column) == F.col("key")).withColumn(column, F.col("code")).drop("key", "code"), codes


def _met(rows: DataFrame, stats: DataFrame | None, binary: bool, run: Callable, schema: str) -> DataFrame:
    """What run makes of each pair of blocks."""
    kept = rows.filter("user IS NOT NULL AND item IS NOT NULL").select("user", "item", *([] if binary else ["value"]))
    if binary:
        packed = kept.groupBy("item").agg(F.collect_list("user").alias("users"))
    else:
        entries = kept.groupBy("item").agg(F.collect_list(F.struct("user", F.coalesce("value", F.lit(float("nan"))).alias("value"))).alias("h"))
        packed = entries.select("item", F.col("h.user").alias("users"), F.col("h.value").alias("values"))
    if stats is not None:
        packed = packed.join(stats.select(F.col("item").alias("_item"), F.coalesce("norm", F.lit(0.0)).alias("norm")), F.col("item") == F.col("_item")).drop("_item")
    else:
        packed = packed.withColumn("norm", F.lit(0.0))
    packed = staged(packed, "packed")
    n = packed.count()
    blocks = max(1, math.ceil(n / BLOCK_ITEMS), min(LEAST_BLOCKS, math.ceil(n / LEAST_ITEMS)))
    own, other = F.pmod(F.xxhash64("item"), F.lit(blocks)), F.col("other")
    dealt = packed.withColumn("own", own).withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long"))))
    dealt = dealt.select((F.least("own", other) * blocks + F.greatest("own", other)).alias("pair"), F.when(F.col("own") <= other, 0).otherwise(1).alias("side"), (F.col("own") == other).alias("lone"), "item", "norm", "users", *([] if binary else ["values"]))
    met = dealt.repartition(blocks * (blocks + 1) // 2, "pair").sortWithinPartitions("pair")
    return met.mapInArrow(_grouped(run, binary), schema)


def pair_products(prepared: Prepared, best: int | None = None, least: float | None = None) -> DataFrame:
    """(item_i, item_j, cooc, dot, n_i, n_j) of all pairs that share a user. With best, at least those that are among the best so many of
    either item, and with least, at least those that reach it, where SCORES knows the measure."""
    binary, score = prepared.measure.binary, SCORES.get(prepared.measure.name)
    best, least = (best, least) if score is not None else (None, None)
    rows, _ = _numbers(prepared.inter, "user")
    rows, codes = _numbers(rows, "item")
    stats = prepared.item_stats if codes is None else prepared.item_stats.join(codes, F.col("item") == F.col("key")).select(F.col("code").alias("item"), "norm")
    run = lambda a, b: _every_pair(a, b, best, score, least)
    found = _met(rows, stats, binary, run, "item_i long, item_j long, cooc long, dot double, n_i double, n_j double")
    if codes is not None:
        return decode_ids(found, codes, "item_i", "item_j")
    kind = prepared.inter.schema["item"].dataType
    return found.withColumns({c: F.col(c).cast(kind) for c in ("item_i", "item_j")})


def overlap_scores(inter: DataFrame) -> DataFrame:
    """(user, item, score): the counts of items that a user shares with every user, himself included, summed over what those know."""
    rows, items = _numbers(inter.select("user", "item"), "item")
    rows, users = _numbers(rows, "user")
    turned = rows.select(F.col("item").alias("user"), F.col("user").alias("item"))
    found = _met(turned, None, True, _sums_over, "item long, user long, score long")
    found = found.groupBy(F.col("item").alias("user"), F.col("user").alias("item")).agg(F.sum("score").alias("score"))
    for column, codes in (("user", users), ("item", items)):
        found = found.withColumn(column, F.col(column).cast(inter.schema[column].dataType)) if codes is None else decode_ids(found, codes, column)
    return found.select("user", "item", "score")
