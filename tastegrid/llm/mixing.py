"""Mixing sources to target weights by pivotal dependent rounding.

A source's rate is its target over its size. A document gets the whole part of the rate as copies, and the rest is a
fractional copy. Fractional copies meet in pairs, and word mass moves at random from one to the other until one of them
is 0 or 1; expectations stay, and so does the sum of words.
The pairs form a reduction tree. Documents of a source stand in the order of their sizes, longest first, and are cut into
chunks of some dozens; a task folds a chunk in that order and hands on at most one fractional document, and the next level does
the same with those, until one is left of each source, which is drawn by its remaining fraction. So every document is taken as
often as its rate on average, and a source misses its target by less than the size of its last document. That this one be
short, the longest LONGEST of a source (half of it at most), which would find too few partners of their kind, are first paired one
after the other with all that stand behind them as one: these give or take in proportion to size, and go on with a new fraction.

Only DataFrame functions. A document's chunk follows from how many documents of its source are longer, which a table of the
distinct sizes of each source tells, and from a hash among documents of one size: so a hot source makes more chunks, not longer
ones, no group of unbounded size is collected, and a rerun makes the same chunks however the rows are laid out. Random numbers
are hashes of doc_id, copy number, seed and level.

Defined cases. A null source is a source of its own and ranks last. Null or empty text has size 0 and takes 0 words. A
null doc_id is a value like others; rows that repeat doc_id, source and text are numbered and drawn one by one. With no words at
all every target is 0. An empty table gives an empty table. Extra columns, whatever their names, are ignored by `mix` and kept
as they are by `mixed`.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .shared import small_enough, word_count, written

#: Fixed: weights of the sources in code point order, repeating, and the most copies of a document.
WEIGHTS = (5, 2, 1)
MOST_COPIES = 3
#: Documents of a chunk, on average, and the longest of a source that are paired with the rest of it.
CHUNK = 48
LONGEST = 256
#: A fractional document in a chunk.
ITEM = "struct<key:double,u:double,doc_id:bigint,text_hash:bigint,copy_no:int,size:bigint,mass:double,source_size:bigint,target:double,base:int>"
#: Rows of the table of sources up to which it is broadcast.
BROADCAST_SOURCES = 100_000


def source_targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: int = MOST_COPIES) -> DataFrame:
    """(source, source_size, target, n_docs): the share of each source by weight; what exceeds the cap is shared anew.

    Closed form of the repeated resharing: in ascending order of cap over weight, a source is capped as long as the level
    that the rest would get is above its ratio."""
    totals = sizes.groupBy("source").agg(F.sum("size").alias("source_size"), F.count("*").alias("n_docs"))
    place = F.row_number().over(Window.orderBy(F.col("source").isNull(), F.col("source"))) - 1
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (place % len(weights)) + 1)
    ranked = totals.withColumn("weight", weight).withColumn("cap", F.col("source_size") * F.lit(float(most)))
    order = Window.orderBy(F.col("cap") / F.col("weight"), F.col("source").isNull(), "source")
    whole = Window.partitionBy()
    ranked = ranked.withColumns({
        "_capped_before": F.coalesce(F.sum("cap").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0)),
        "_weight_left": F.sum("weight").over(order.rowsBetween(0, Window.unboundedFollowing)),
        "_all": F.sum("source_size").over(whole).cast("double"),
    })
    level = (F.col("_all") - F.col("_capped_before")) / F.col("_weight_left")
    ranked = ranked.withColumn("_level", level).withColumn("_is_capped", F.col("_level") * F.col("weight") >= F.col("cap"))
    ranked = ranked.withColumn("_share", F.min(F.when(~F.col("_is_capped"), F.struct(F.col("cap") / F.col("weight"), F.col("source").isNull(), F.col("source"), F.col("_level").alias("level")))).over(whole)["level"])
    target = F.when(F.col("_is_capped"), F.col("cap")).otherwise(F.col("_share") * F.col("weight"))
    return ranked.select("source", "source_size", target.alias("target"), "n_docs")


def uniform(seed: int, level: int) -> Column:
    """A number in (0, 1) from what identifies a row."""
    return (F.shiftrightunsigned(F.xxhash64("doc_id", "text_hash", "copy_no", F.lit(seed), F.lit(level)), 11).cast("double") + 0.5) / float(1 << 53)


def fold(items: Column) -> Column:
    """Folds a chunk in order: struct(carry, done), carry the one item still fractional (or null), done the settled ones."""
    start = F.struct(F.lit(None).cast(ITEM).alias("carry"), F.array().cast(f"array<{ITEM}>").alias("done"))

    def moved(x: Column, mass: Column) -> Column:
        return x.withField("mass", mass)

    def step(state: Column, new: Column) -> Column:
        old, done = state["carry"], state["done"]
        room_old, room_new = old["size"] - old["mass"], new["size"] - new["mass"]
        up = F.least(room_old, new["mass"])  # to the old one
        down = F.least(old["mass"], room_new)  # from the old one
        rise = new["u"] * (up + down) < down
        sum_ = old["mass"] + new["mass"]
        full_old, full_new = old["size"].cast("double"), new["size"].cast("double")
        # mass that each has afterwards, with whole values set exactly
        after_old = F.when(rise, F.when(room_old <= new["mass"], full_old).otherwise(sum_)).otherwise(F.when(old["mass"] <= room_new, F.lit(0.0)).otherwise(sum_ - full_new))
        after_new = F.when(rise, F.when(room_old <= new["mass"], sum_ - full_old).otherwise(F.lit(0.0))).otherwise(F.when(old["mass"] <= room_new, sum_).otherwise(full_new))
        a, b = moved(old, after_old), moved(new, after_new)
        old_settled = (after_old == 0.0) | (after_old == full_old)
        new_settled = (after_new == 0.0) | (after_new == full_new)
        pair = F.struct(
            F.when(~new_settled, b).when(~old_settled, a).alias("carry"),
            F.concat(done, F.filter(F.array(F.when(old_settled, a), F.when(new_settled, b)), lambda x: x.isNotNull())).alias("done"),
        )
        return F.when(old.isNull(), F.struct(new.alias("carry"), done.alias("done"))).otherwise(pair)

    return F.aggregate(items, start, step)


def pair_with_rest(items: Column, words: Column, fraction: Column) -> Column:
    """Pairs documents, longest first, each with all that stand behind it as one, of so many words with it: struct(words, share,
    done), share the fraction that those behind the last are left with, done the documents with their masses."""
    start = F.struct(words.alias("words"), fraction.alias("share"), F.array().cast(f"array<{ITEM}>").alias("done"))

    def step(state: Column, new: Column) -> Column:
        full, words = new["size"].cast("double"), state["words"] - new["size"]
        mass, pool = state["share"] * full, state["share"] * words
        up, down = F.least(full - mass, pool), F.least(mass, words - pool)
        rise = new["u"] * (up + down) < down
        after = F.when(rise, F.when(full - mass <= pool, full).otherwise(mass + pool)).otherwise(F.when(mass <= words - pool, F.lit(0.0)).otherwise(mass - down))
        rest = F.when(rise, F.when(pool <= full - mass, F.lit(0.0)).otherwise((pool - up) / words)).otherwise(F.when(words - pool <= mass, F.lit(1.0)).otherwise((pool + down) / words))
        return F.struct(words.alias("words"), rest.alias("share"), F.concat(state["done"], F.array(new.withField("mass", after))).alias("done"))

    return F.aggregate(items, start, step)


def _chunks(rows: DataFrame) -> DataFrame:
    """(_no, _size, begin, parts, long): for each source and size the first chunk of its documents, over how many they are spread,
    and whether they are among the longest, at most LONGEST and half of a source. Windows run over the distinct sizes of a source."""
    sizes = rows.groupBy(F.col("source_no").alias("_no"), F.col("size").alias("_size")).agg(F.count("*").alias("n"))
    own = Window.partitionBy("_no")
    before = F.coalesce(F.sum("n").over(own.orderBy(F.col("_size").desc()).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    most = F.least(F.lit(LONGEST), F.floor(F.sum("n").over(own) / 2))
    return sizes.select("_no", "_size", F.floor(before / CHUNK).alias("begin"), F.greatest(F.lit(1), F.ceil(F.col("n") / CHUNK)).alias("parts"), (before + F.col("n") <= most).alias("long"))


def _keyed(docs: DataFrame, text: str, doc_id: str, source: str) -> list[Column]:
    """What tells documents apart: doc_id, source, a hash of the text. Rows that agree in these are interchangeable."""
    return [F.col(doc_id).cast("long").alias("doc_id"), F.col(source).alias("source"), F.xxhash64(F.col(text)).alias("text_hash")]


def _numbered(rows: DataFrame) -> Column:
    return F.row_number().over(Window.partitionBy("doc_id", "source", "text_hash").orderBy(F.lit(0)))


def mix(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: int = MOST_COPIES, seed: int = 17, text: str = "text", doc_id: str = "doc_id", source: str = "source") -> DataFrame:
    """One row for each document: doc_id, copy_no (number among rows equal in doc_id, source and text), size, source_size, target,
    copies, taken; and source and text_hash, which with doc_id and copy_no name a row."""
    sizes = docs.select(*_keyed(docs, text, doc_id, source), word_count(F.col(text)).alias("size"))
    rows = written(sizes.withColumn("copy_no", _numbered(sizes)), "mix-sizes")
    sources = written(source_targets(rows, weights, most), "mix-sources")
    rate = F.when(F.col("source_size") > 0, F.least(F.col("target") / F.col("source_size"), F.lit(float(most)))).otherwise(F.lit(0.0))
    known = rows.join(small_enough(sources.withColumnRenamed("source", "_source"), BROADCAST_SOURCES), F.col("source").eqNullSafe(F.col("_source"))).drop("_source")
    known = known.withColumn("rate", rate).withColumn("base", F.floor("rate").cast("int"))
    known = known.withColumn("mass", (F.col("rate") - F.col("base")) * F.col("size"))
    kept = ["doc_id", "source", "text_hash", "copy_no", "size", "source_size", "target", "base"]
    settled = [known.filter(F.col("mass") <= 0.0).select(*kept, F.lit(0).alias("extra"))]
    open_ = known.filter(F.col("mass") > 0.0).withColumn("source_no", F.xxhash64("source", F.col("source").isNull()))
    chunks = written(_chunks(open_), "mix-chunks")
    spread = F.pmod(F.xxhash64("doc_id", "text_hash", "copy_no", F.lit(seed), F.lit("chunk")), F.col("parts"))
    placed = open_.join(chunks, (F.col("source_no") == F.col("_no")) & (F.col("size") == F.col("_size")))
    def items(level: int) -> Column:
        item = F.struct((-F.col("size")).cast("double").alias("key"), uniform(seed, level).alias("u"), "doc_id", "text_hash", "copy_no", "size", "mass", "source_size", "target", "base")
        return F.sort_array(F.collect_list(item)).alias("items")

    own = lambda x: [F.col("source") if c == "source" else F.col(f"{x}.{c}").alias(c) for c in kept]
    rest = placed.groupBy(F.col("source_no").alias("_rest")).agg(F.sum("size").cast("double").alias("words"))
    listed = placed.filter("long").groupBy("source_no", "source").agg(items(-2), F.first(F.col("mass") / F.col("size")).alias("fraction"))
    listed = listed.join(rest, F.col("source_no") == F.col("_rest"))
    paired = written(listed.select("source_no", "source", pair_with_rest(F.col("items"), F.col("words"), F.col("fraction")).alias("state")), "mix-longest")
    after = paired.select("source_no", "source", F.explode("state.done").alias("x")).select("source_no", *own("x"), F.col("x.mass").alias("mass"), F.lit(0).cast("long").alias("chunk"))
    shares = paired.select(F.col("source_no").alias("_rest"), F.col("state.share").alias("share"))
    others = placed.filter("NOT long").join(small_enough(shares, BROADCAST_SOURCES), F.col("source_no") == F.col("_rest"), "left")
    others = others.withColumn("mass", F.when(F.col("share") >= 1.0, F.col("size").cast("double")).otherwise(F.coalesce(F.col("share") * F.col("size"), F.col("mass"))))
    drawn = others.select("source_no", *kept, "mass", (F.col("begin") + spread).cast("long").alias("chunk")).unionByName(after)
    whole = (F.col("mass") <= 0.0) | (F.col("mass") >= F.col("size"))
    settled.append(drawn.filter(whole).select(*kept, (F.col("mass") > 0.0).cast("int").alias("extra")))
    left = drawn.filter(~whole)
    last, level = chunks.agg(F.max(F.col("begin") + F.col("parts") - 1)).first()[0], 0
    while last is not None:
        grouped = left.groupBy("source_no", "source", "chunk").agg(items(level))
        folded = written(grouped.select("source_no", "source", "chunk", fold(F.col("items")).alias("state")), f"mix-level-{level}")
        settled.append(folded.select("source", F.explode("state.done").alias("x")).select(*own("x"), (F.col("x.mass") > 0.0).cast("int").alias("extra")))
        one = folded.filter(F.col("state.carry").isNotNull()).select("source_no", F.floor(F.col("chunk") / CHUNK).alias("chunk"), "source", *[F.col(f"state.carry.{c}").alias(c) for c in [*kept, "mass"] if c != "source"])
        if last == 0:  # what is left of each source is drawn by its fraction
            settled.append(one.select(*kept, (uniform(seed, -1) * F.col("size") < F.col("mass")).cast("int").alias("extra")))
            break
        left, last, level = one, last // CHUNK, level + 1
    every = reduce(DataFrame.unionByName, settled)
    copies = (F.col("base") + F.col("extra")).alias("copies")
    out = ["doc_id", "source", "text_hash", "copy_no", "size", "source_size", "target"]
    return every.select(*out, copies).withColumn("taken", F.col("copies") * F.col("size"))


def mixed(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", source: str = "source", **options) -> DataFrame:
    """The mix itself: every document as often as it is drawn, with its own columns."""
    keys = ["doc_id", "source", "text_hash", "copy_no"]
    drawn = mix(docs, text=text, doc_id=doc_id, source=source, **options).select(*keys, "copies")
    drawn = written(drawn, "mix-copies")
    repeated = not drawn.filter("copy_no > 1").isEmpty()
    packed = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("doc"), *_keyed(docs, text, doc_id, source))
    packed = packed.withColumn("copy_no", _numbered(packed) if repeated else F.lit(1))
    chosen = drawn.filter("copies > 0").select(*[F.col(k).alias(f"d_{k}") for k in keys], "copies").hint("shuffle_hash")  # it grows with the documents: a shuffle at every size, with the narrow side as the table
    same = reduce(lambda a, b: a & b, [F.col(k).eqNullSafe(F.col(f"d_{k}")) for k in keys])
    both = packed.join(chosen, same)
    return both.select("doc", F.explode(F.sequence(F.lit(1), F.col("copies")))).select("doc.*")
