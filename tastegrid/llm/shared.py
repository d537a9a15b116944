"""Helpers that the training-data operators share: the shared folder, written intermediate tables, white space."""

from __future__ import annotations

import atexit
import contextlib
import gc
import tempfile
import uuid
import zipfile
from collections.abc import Callable, Iterator
from pathlib import Path

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Fixed: the white space of all contracts, as a regular expression class and as characters.
WS_CLASS = r"[\x20\x09-\x0D]"
WS_CHARS = " \t\n\x0b\x0c\r"

_written: list[tuple[SparkSession, str]] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or a local folder of our own where that is unset."""
    own = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if not own:
        current = spark.sparkContext._jsc.sc().getCheckpointDir()
        if current.isDefined():
            return current.get()
        own = "file://" + tempfile.mkdtemp(prefix="tastegrid-")
        spark.sparkContext.setCheckpointDir(own)
        return spark.sparkContext._jsc.sc().getCheckpointDir().get()
    return own


def new_path(spark: SparkSession, name: str) -> str:
    """A fresh path in the shared folder; it is removed when the driver's process ends."""
    path = f"{shared_dir(spark).rstrip('/')}/tastegrid/{spark.sparkContext.applicationId}/{name}-{uuid.uuid4().hex[:12]}"
    _written.append((spark, path))
    return path


def remove(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


@atexit.register
def _remove_all() -> None:
    for spark, path in _written:
        try:
            remove(spark, path)
        except Exception:  # the session may be gone already
            return


#: Rows that Spark hands to a Python worker at a time while a table is written. Its own setting is for narrow rows; rows here hold
#: texts or sets, and both sides keep a batch outside the heap.
BATCH_ROWS = 1000
_BATCH = "spark.sql.execution.arrow.maxRecordsPerBatch"


@contextlib.contextmanager
def arrow_batches(spark: SparkSession, rows: int = BATCH_ROWS) -> Iterator[None]:
    """Batches of so many rows at most inside; the session's own setting comes back afterwards."""
    before = spark.conf.get(_BATCH)
    spark.conf.set(_BATCH, str(min(rows, int(before)) if int(before) > 0 else rows))
    try:
        yield
    finally:
        spark.conf.set(_BATCH, before)


def written(df: DataFrame, name: str) -> DataFrame:
    """df as a Parquet table in the shared folder: cuts lineage, survives lost executors and gives later joins a known size.
    `discard` removes it again."""
    spark = df.sparkSession
    path = new_path(spark, name)
    with arrow_batches(spark):
        df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._tastegrid_path = path
    return out


def discard(*tables: DataFrame) -> None:
    """Removes tables that `written` made and that nothing reads any more."""
    for t in tables:
        _remove_now(t.sparkSession, t._tastegrid_path)


def _remove_now(spark: SparkSession, path: str) -> None:
    remove(spark, path)
    _written[:] = [x for x in _written if x[1] != path]


def discard_since(mark: int, *keep: DataFrame) -> None:
    """Removes all tables and folders made since there were `mark` of them (see `made_so_far`), but for those to keep."""
    kept = {k._tastegrid_path for k in keep}
    for spark, path in _written[mark:]:
        if path not in kept:
            _remove_now(spark, path)


def made_so_far() -> int:
    return len(_written)


#: Words of 64 bits of the filter that `without` broadcasts: 64 megabits, whatever the input.
FILTER_WORDS = 1_000_000


def filter_words(slots: DataFrame) -> DataFrame:
    """(word, mask) of a filter's slots, given as a column slot."""
    word, bit = F.shiftright("slot", 6), F.expr("shiftleft(1L, cast(slot & 63 as int))")
    return slots.groupBy(word.alias("word")).agg(F.bit_or(bit).alias("mask"))


def hit_words(rows: DataFrame, masks: DataFrame, slots: list[Column], broadcast: bool) -> DataFrame:
    """rows with a column `hit`: whether all their slots are set. Columns _w.., _m.., _s.., _k.. must not be in rows."""
    out = rows
    for k, slot in enumerate(slots):
        side = masks.select(F.col("word").alias(f"_w{k}"), F.col("mask").alias(f"_m{k}"))
        out = out.withColumn(f"_s{k}", slot).withColumn(f"_k{k}", F.shiftright(f"_s{k}", 6))
        out = out.join(F.broadcast(side) if broadcast else side, F.col(f"_k{k}") == F.col(f"_w{k}"), "left")
    each = [F.coalesce(F.expr(f"(shiftrightunsigned(_m{k}, cast(_s{k} & 63 as int)) & 1L) = 1L"), F.lit(False)) for k in range(len(slots))]
    every = each[0]
    for x in each[1:]:
        every = every & x
    return out.withColumn("hit", every).select(*rows.columns, "hit")


def without(docs: DataFrame, keys: dict[str, Column], touched: DataFrame) -> DataFrame:
    """docs less the rows whose keys stand in touched with drop true; of the rows of each key with drop false one stays.

    touched: (the keys by their names, drop), distinct keys, a written table. A filter of bounded size over its keys is
    broadcast; rows that it clears stay in their task, and only the others are shuffled, by all keys, so that a large group
    spreads. Where touched outgrows the filter more rows are shuffled, and the result is the same. The columns of docs are
    packed into one meanwhile, so no name of theirs can clash."""
    n = touched.count()
    if n == 0:
        return docs
    bits = min(FILTER_WORDS * 64, max(1 << 16, 1 << (16 * n - 1).bit_length()))
    slots = lambda: [F.pmod(F.xxhash64(*[F.col(k) for k in keys], F.lit(salt)), F.lit(bits)) for salt in (1, 2)]
    masks = written(filter_words(touched.select(F.explode(F.array(*slots())).alias("slot"))), "filter")
    packed = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("doc"), *[c.alias(k) for k, c in keys.items()])
    tested = hit_words(packed, masks, slots(), True)
    named = touched.select(*[F.col(k).alias(f"t_{k}") for k in keys], "drop")
    same = None
    for k in keys:
        one = F.col(k).eqNullSafe(F.col(f"t_{k}"))
        same = one if same is None else same & one
    met = tested.filter("hit").join(named, same, "left")
    single = met.filter("drop IS NULL").select("doc")
    if not touched.filter("NOT drop").isEmpty():
        single = single.unionByName(met.filter("NOT drop").dropDuplicates(list(keys)).select("doc"))
    return tested.filter("NOT hit").select("doc").unionByName(single).select("doc.*")


def losers(rows: DataFrame, group: str) -> DataFrame:
    """What `without` removes so that one row of each group stays: that with the smallest id (null last), then the smallest
    text_hash, then any one. rows: (id, text_hash, group), a row for each document."""
    best = F.min(F.struct(F.col("id").isNull().alias("none"), F.col("id").alias("id"), F.col("text_hash").alias("text_hash")))
    groups = written(rows.groupBy(F.col(group).alias("_group")).agg(best.alias("best"), F.count("*").alias("n")).filter("n > 1").drop("n"), "groups")
    wins = F.col("best.id").eqNullSafe(F.col("id")) & (F.col("best.text_hash") == F.col("text_hash"))
    counted = rows.join(groups, F.col(group) == F.col("_group")).withColumn("drop", ~wins).groupBy("id", "text_hash", "drop").agg(F.count("*").alias("n"))
    out = written(counted.filter("drop OR n > 1").drop("n"), "losers")
    discard(groups)
    return out


def row_keys(text: str, doc_id: str) -> dict[str, Column]:
    """What `losers` and `without` know a document by."""
    return {"id": F.col(doc_id).cast("long"), "text_hash": F.xxhash64(F.coalesce(F.col(text).cast("string"), F.lit("")))}


def strip_ws(text: Column) -> Column:
    """text without any white space character."""
    return F.regexp_replace(text, WS_CLASS + "+", "")


def words_of(text: Column) -> Column:
    """The words of a text (null: none). Both ends are trimmed first, so that no empty word can arise."""
    trimmed = F.btrim(F.coalesce(text, F.lit("")), F.lit(WS_CHARS))
    return F.when(trimmed == "", F.array().cast("array<string>")).otherwise(F.split(trimmed, WS_CLASS + "+"))


def word_count(text: Column) -> Column:
    """Number of words, without building them."""
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def small_enough(df: DataFrame, rows: int) -> DataFrame:
    """Asks for a broadcast of df if it has at most so many rows, which a count checks; else Spark joins it by shuffle."""
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df


_shipped: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Sends this package to the executors once an application, so that their Python finds it wherever it was started from."""
    app = spark.sparkContext.applicationId
    if app in _shipped:
        return
    root = Path(__file__).resolve().parents[1]
    target = Path(tempfile.mkdtemp(prefix="tastegrid-code-")) / "tastegrid_code.zip"
    with zipfile.ZipFile(target, "w") as z:
        for p in sorted(root.rglob("*.py")):
            z.write(p, p.relative_to(root.parent))
    spark.sparkContext.addPyFile(str(target))
    _shipped.add(app)


def give_back() -> None:
    """Returns what a worker has freed to the system, as workers stay after a task and others share their machine."""
    import ctypes

    import pyarrow as pa

    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # a C library of another kind
        ctypes.CDLL(None).malloc_trim(0)


def give_back_heaps(spark: SparkSession) -> None:
    """Has the executors collect their garbage now. A JVM keeps a heap at its largest as long as nothing calls for a whole collection, and
    Python workers of the same executor need that memory. A task for each core asks; where tasks gather on some executors the
    others keep theirs, which costs memory and nothing else."""
    n = spark.sparkContext.defaultParallelism
    spark.range(0, n, 1, n).selectExpr("java_method('java.lang.System', 'gc') AS done").write.format("noop").mode("overwrite").save()


def map_arrow(df: DataFrame, function: Callable[[Iterator], Iterator], schema: str) -> DataFrame:
    """df.mapInArrow, with this package at hand on the executors, and memory given back at the end of each task."""
    ship(df.sparkSession)

    def run(batches: Iterator) -> Iterator:
        try:
            yield from function(batches)
        finally:
            give_back()

    return df.mapInArrow(run, schema)
