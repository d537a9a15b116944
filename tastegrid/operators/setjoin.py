"""How many pairs of items reach a Jaccard similarity, and the sum over them, where pairs are too many to be shuffled or written.

Items with equal sets of users become one set with a multiplicity: the pairs among them are counted, not made. Sets of few users meet by
prefix: similar sets share one of the first users of each, in an order that puts users with few items first, and a pair is counted where
its first shared user is the key. Larger sets lie in blocks in order of size, and only blocks whose sizes can be similar are multiplied,
some pairs of blocks at a time. Tasks hand on two sums each. Every pair that reaches the threshold is counted, once."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.staging import broadcast_frame, global_rank, in_slices, staged
from .product import Product, Side

#: Users of a set up to which it meets others by prefix; sets and entries of a block; entries that are shipped at once.
SMALL, BLOCK_SETS, BLOCK_ENTRIES, SLICE_ENTRIES = 32, 6_000, 2_000_000, 100_000_000
#: Users up to which their numbers are broadcast, cells and pairs handled at a time.
BROADCAST_USERS, CELLS, PAIRS = 2_000_000, 4_000_000, 20_000
SUMS = "pairs long, total double"


def _side(rows: pa.Table) -> tuple[Side, np.ndarray]:
    lists = rows["codes"].combine_chunks()
    lengths = np.diff(lists.offsets.to_numpy())
    return Side(rows["id"].to_numpy(), lengths.astype(np.float64), lengths, lists.flatten().to_numpy(), None), rows["m"].to_numpy()


def _reaching(a: Side, b: Side, least: float) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Places and similarities of the pairs that reach least."""
    made = Product(a, b)
    step = max(1, CELLS // len(b.ids))
    for k in range(0, len(a.ids), step):
        part = slice(k, min(k + step, len(a.ids)))
        cooc = made.rows(part)[1]
        share = least / (1 + least)  # of both sizes together, that a pair must share
        need = (share * a.norms[part]).astype(np.float32)[:, None] + (share * b.norms).astype(np.float32)[None, :]
        x, y = np.nonzero(cooc >= need * np.float32(1 - 1e-5))
        x, c = x + k, cooc[x, y].astype(np.float64)
        if a is b:
            own = a.ids[x] < b.ids[y]
            x, y, c = x[own], y[own], c[own]
        s = c / (a.norms[x] + b.norms[y] - c)
        ok = (s >= least) & (c > 0)
        yield x[ok], y[ok], s[ok]


def _by_key(least: float, small: int):
    """Rows in the order of keys; of each key the pairs whose first shared user it is."""

    def summed(rows: pa.Table, key: int) -> tuple[int, float]:
        side, m = _side(rows)
        pairs, total = 0, 0.0
        early = np.full((len(side.ids), small), -1, dtype=np.int32)
        place = np.arange(len(side.users)) - np.repeat(np.cumsum(side.norms.astype(np.int64)) - side.norms.astype(np.int64), side.norms.astype(np.int64))
        before = side.users < key
        early[side.place[before], place[before]] = side.users[before]
        early = early[:, : int(place[before].max()) + 1] if before.any() else early[:, :1]
        for x, y, s in _reaching(side, side, least):
            for k in range(0, len(x), PAIRS):
                i, j = x[k : k + PAIRS], y[k : k + PAIRS]
                mine, theirs = early[i], early[j]
                shared = np.zeros(len(i), dtype=bool)
                for c in range(mine.shape[1]):
                    shared |= ((mine[:, c : c + 1] == theirs) & (mine[:, c : c + 1] >= 0)).any(axis=1)
                weight = (m[i] * m[j])[~shared]
                pairs, total = pairs + int(weight.sum()), total + float((weight * s[k : k + PAIRS][~shared]).sum())
        return pairs, total

    return _each(summed)


def _by_blocks(least: float, small: int):
    def summed(rows: pa.Table, _: int) -> tuple[int, float]:
        sides = [rows.filter(pa.compute.equal(rows["side"], k)) for k in (0, 1)]
        a, ma = _side(sides[0])
        b, mb = (a, ma) if not sides[1].num_rows else _side(sides[1])
        pairs, total = 0, 0.0
        for x, y, s in _reaching(a, b, least):
            large = np.maximum(a.norms[x], b.norms[y]) > small  # the others met by prefix
            weight = (ma[x] * mb[y])[large]
            pairs, total = pairs + int(weight.sum()), total + float((weight * s[large]).sum())
        return pairs, total

    return _each(summed)


def _each(summed):
    """Sums over the groups of a task's rows, which stand in the order of their first column."""

    def over(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import pyarrow.compute  # noqa: F401

        held, now, pairs, total = [], None, 0, 0.0

        def close() -> None:
            nonlocal pairs, total
            rows = pa.Table.from_batches(held)
            if rows.num_rows > 1:
                p, t = summed(rows, now)
                pairs, total = pairs + p, total + t

        for batch in batches:
            key = batch.column(0).to_numpy()
            cuts = [0, *(np.nonzero(np.diff(key))[0] + 1).tolist(), len(key)]
            for lo, hi in zip(cuts[:-1], cuts[1:]):
                if hi > lo:
                    if held and key[lo] != now:
                        close()
                        held = []
                    now = int(key[lo])
                    held.append(batch.slice(lo, hi - lo))
        if held:
            close()
        yield pa.RecordBatch.from_arrays([pa.array([pairs], pa.int64()), pa.array([total], pa.float64())], names=["pairs", "total"])

    return over


def _sets(inter: DataFrame) -> DataFrame:
    """(id, codes, n, m): the distinct sets of users, as sorted numbers, and how many items have each."""
    known = inter.filter("user IS NOT NULL AND item IS NOT NULL").select("user", "item")
    degrees = staged(known.groupBy("user").agg(F.count("*").alias("degree")), "degrees")
    codes = staged(global_rank(degrees, [F.col("degree").asc(), F.col("user").asc()], "code").select(F.col("user").alias("_user"), F.col("code").cast("int").alias("code")), "user-codes")
    side = broadcast_frame(codes, BROADCAST_USERS)
    entries = known.join(codes if side is None else side, F.col("user") == F.col("_user")).select("item", "code")
    lists = entries.groupBy("item").agg(F.sort_array(F.collect_list("code")).alias("codes"))
    sets = lists.groupBy("codes").agg(F.count("*").alias("m"))
    return staged(sets.select(F.monotonically_increasing_id().alias("id"), "codes", F.size("codes").alias("n"), "m"), "sets")


def _block_sums(sets: DataFrame, least: float) -> DataFrame | None:
    """Sums over the pairs of which one set at least is large."""
    spark = sets.sparkSession
    ranked = global_rank(sets.filter(F.col("n") > F.floor(F.lit(SMALL * least))), [F.col("n").asc(), F.col("id").asc()], "place")
    size = F.floor(F.log2("n"))
    ranked = ranked.withColumn("class", size).withColumn("room", F.greatest(F.lit(1), F.least(F.lit(BLOCK_SETS), F.floor(F.lit(BLOCK_ENTRIES) / F.pow(F.lit(2.0), size + 1)))))
    first = ranked.groupBy("class").agg(F.min("place").alias("_first")).withColumnRenamed("class", "_class")
    blocks = ranked.join(F.broadcast(first), F.col("class") == F.col("_class"))
    blocks = staged(blocks.select((F.col("class") * 1_000_000 + F.floor((F.col("place") - F.col("_first")) / F.col("room"))).alias("block"), "id", "codes", "n", "m"), "set-blocks")
    told = blocks.groupBy("block").agg(F.min("n").alias("low"), F.max("n").alias("high"), F.sum("n").alias("entries")).orderBy("block").collect()
    plan, shipped = [], 0  # of each pair its slice
    for i, a in enumerate(told):
        for b in told[i:]:
            if b["low"] * least > a["high"] + 1e-6:
                break
            if b["high"] > SMALL:
                plan.append((len(plan), shipped // SLICE_ENTRIES, a["block"], b["block"]))
                shipped += a["entries"] + (b["entries"] if b is not a else 0)
    if not plan:
        return None

    def one(k: int) -> DataFrame:
        own = [p for p in plan if p[1] == k]
        rows = [(no, a, 0) for no, _, a, b in own] + [(no, b, 1) for no, _, a, b in own if a != b]
        side = F.broadcast(spark.createDataFrame(rows, "pair long, _block long, side int"))
        met = blocks.join(side, F.col("block") == F.col("_block")).select("pair", "side", "id", "codes", "m")
        return met.repartition(len(own), "pair").sortWithinPartitions("pair").mapInArrow(_by_blocks(least, SMALL), SUMS)

    return in_slices(plan[-1][1] + 1, one, "set-sums")


def similar_pairs(inter: DataFrame, least: float) -> DataFrame:
    """One row (pairs, total): the pairs of items whose sets of users have a Jaccard similarity of least or more (0 < least <= 1), and the
    sum of their similarities (null without a pair)."""
    if not 0 < least <= 1:
        raise ValueError("least must be above 0 and 1 at most")
    sets = _sets(inter)
    equal = sets.select((F.col("m") * (F.col("m") - 1) / 2).cast("long").alias("pairs")).filter("pairs > 0").select("pairs", F.col("pairs").cast("double").alias("total"))
    prefix = F.slice("codes", F.lit(1), (F.col("n") - F.ceil(F.col("n") * F.lit(least) - F.lit(1e-9)) + 1).cast("int"))
    keyed = sets.filter(F.col("n") <= SMALL).select(F.explode(prefix).alias("key"), "id", "codes", "m")
    small = staged(keyed.repartition("key").sortWithinPartitions("key").mapInArrow(_by_key(least, SMALL), SUMS), "small-sums")
    large = _block_sums(sets, least)
    every = equal.unionByName(small) if large is None else equal.unionByName(small).unionByName(large)
    found = every.agg(F.coalesce(F.sum("pairs"), F.lit(0)).alias("pairs"), F.sum("total").alias("total"))
    return found.select("pairs", F.when(F.col("pairs") > 0, F.col("total")).alias("total"))
