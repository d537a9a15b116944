"""A content-addressed store of token ids.

A rolling hash over the last few ids cuts each document's id stream into chunks, so equal passages give equal chunks wherever
they stand. A chunk is named by its digest and stored once; a document is a recipe, the list of its chunks, and the digest of a
recipe is the document's root. Documents in ascending doc_id order are the leaves of a hash tree: a leaf binds a document's place,
id, length, CRC and root, and a node is the digest of up to FAN hashes in order. The manifest holds all inner nodes, is written
last and makes a version visible. Reading checks documents against the tree, chunks against their names and recipes against
their roots.

Layout of a store, all Parquet: `objects` (row, doc_id, seq, n, name, payload: ids as little-endian unsigned integers of 2 or 4
bytes, null where the chunk is stored with another row; root on a document's first row), `documents` (ascending doc_id: part,
no, doc_id, start, n_tokens, ids_crc32, root) and `manifest` (level, node, n_docs, n_tokens, hash, width of an id).

One shuffle carries payloads: a chunk's first occurrence in a task goes to the task of its name; repeats carry no payload and
are dealt out at random, so a chunk that a third of the documents share sends at most one payload from each task. Reading back,
a chunk is reduced to its length and CRC before names are joined, and CRCs of chunks are combined into those of documents;
`read_ids` puts the ids themselves together.

Style: mapInArrow for encoding and checking, DataFrames for the rest.

Defined cases. Null or empty text: the end id alone. A null doc_id sorts first; repeated rows are stored one by one, and share
all chunks. An empty table gives an empty store. Extra columns are not stored. Texts are encoded some megabytes at a time.
"""

from __future__ import annotations

import hashlib
import json
import math
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .pieces import Known, cut, gathered, lines_of, put_together
from .shared import arrow_batches, give_back_heaps, map_arrow, new_path, written
from .short_words import ShortWords, shown_bytes

#: Id that ends a document; ids of the rolling window; a boundary falls on one position in AVERAGE (a power of two), at least LEAST
#: ids and at most MOST apart.
END = 2
WINDOW, AVERAGE, LEAST, MOST = 6, 512, 128, 4096
#: Names of chunks that a task remembers as sent, in each of two generations; hashes below a node of the tree.
SEEN = 200_000
FAN = 256


class Encoder:
    """The tokenizers library over one file. Where its pre-tokenizer is the byte-level one, texts are cut at single spaces, and
    the distinct pieces of a batch are encoded side by side; a piece begins where a token begins with a space. A literal of
    an added token in a text becomes that token's id, as the library has it by default."""

    def __init__(self, path: str) -> None:
        from tokenizers import Tokenizer

        self.tool = Tokenizer.from_file(path)
        # texts that hold one of these are encoded whole, as the library finds them before it cuts a text
        self.added = [t.content for t in self.tool.get_added_tokens_decoder().values()]
        size = self.tool.get_vocab_size(with_added_tokens=True)
        self.width = 2 if size <= 1 << 16 else 4
        self.kind = f"<u{self.width}"
        own = json.loads(self.tool.to_str())
        before = own["pre_tokenizer"] or {}
        self.cuts = own["normalizer"] is None and before.get("type") == "ByteLevel" and not before.get("add_prefix_space") and before.get("use_regex", True)
        self.begins, self.known = np.zeros(size, dtype=bool), Known()
        if self.cuts:
            space = self.tool.pre_tokenizer.pre_tokenize_str(" ")[0][0]  # how the library shows a space
            vocab = self.tool.get_vocab(with_added_tokens=False)
            self.begins[[i for token, i in vocab.items() if token.startswith(space)]] = True
        model = own["model"]
        plain = self.cuts and model["type"] == "BPE" and not any(model.get(k) for k in ("dropout", "continuing_subword_prefix", "end_of_word_suffix", "ignore_merges"))
        pairs = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in model["merges"]] if plain else []
        self.words = ShortWords(vocab, pairs) if pairs and all(c in vocab for c in shown_bytes()) else None

    def _whole(self, texts: list[str]) -> list[np.ndarray]:
        return [np.array(e.ids, dtype=self.kind) for e in self.tool.encode_batch_fast(texts, add_special_tokens=False)]

    def _bodies(self, bodies: pa.StringArray) -> pa.ListArray:
        """Ids of each body behind a space; short words by numpy, which takes a third of the library's time."""
        simple = self.words.simple(bodies) if self.words is not None else np.zeros(len(bodies), dtype=bool)
        if not simple.any():
            return self._others(bodies)
        back = np.empty(len(bodies), dtype=np.int64)
        back[np.concatenate((np.nonzero(simple)[0], np.nonzero(~simple)[0]))] = np.arange(len(bodies))
        own = self.words.ids_of(bodies.filter(pa.array(simple)), self.kind)
        return pa.concat_arrays([own, self._others(bodies.filter(pa.array(~simple)))]).take(pa.array(back))

    def _others(self, bodies: pa.StringArray) -> pa.ListArray:
        """The same by the library."""
        ids = np.concatenate([np.zeros(0, dtype=self.kind), *(self._whole(lines_of(bodies)) if len(bodies) else [])])
        begins = np.nonzero(self.begins[ids])[0]
        if len(begins) == len(bodies):
            return pa.ListArray.from_arrays(pa.array(np.append(begins, len(ids)).astype(np.int32)), pa.array(ids))
        return self._lists([" " + b for b in bodies.to_pylist()])  # a vocabulary where a space can stand inside a piece

    def _lists(self, texts: list[str]) -> pa.ListArray:
        each = self._whole(texts)
        return pa.ListArray.from_arrays(pa.array(np.cumsum([0, *map(len, each)]).astype(np.int32)), pa.array(np.concatenate([np.zeros(0, dtype=self.kind), *each])))

    def encode(self, texts: pa.Array) -> list[np.ndarray]:
        """The ids of each text, the end id included."""
        if not self.cuts:
            return [np.append(x, np.array([END], dtype=self.kind)) for x in self._whole([t or "" for t in texts.to_pylist()])]
        made = cut(texts, self.added)
        lists = pa.concat_arrays([self.known.ids_of(made.bodies, self._bodies), self._lists(made.heads.to_pylist())])
        whole = made.whole.tolist()
        instead = dict(zip(whole, self._whole([texts[k].as_py() for k in whole])))
        return [np.append(x, np.array([END], dtype=self.kind)) for x in put_together(lists, made, instead)]


_encoders: dict[str, Encoder] = {}


def encoder(path: str) -> Encoder:
    if path not in _encoders:
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        _encoders[path] = Encoder(path)
    return _encoders[path]


def public_file(name: str = "byte_bpe_50k.json") -> str:
    """Path of a public tokenizer."""
    from tastegrid import _tokenizer_assets

    return _tokenizer_assets.path(name)


#: A fixed pseudo-random number for each id, from a rule.
_GEAR = (np.arange(1 << 16, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(20)).astype(np.uint32)


def boundaries(ids: np.ndarray) -> list[int]:
    """Ends of the chunks of an id stream: where the hash of the last WINDOW ids is 0 modulo AVERAGE, within LEAST and MOST."""
    n = len(ids)
    if n <= LEAST:
        return [n]
    gear = _GEAR[ids & 0xFFFF]
    rolled = np.zeros(n - WINDOW + 1, dtype=np.uint32)
    for k in range(WINDOW):
        rolled = rolled * np.uint32(0x01000193) + gear[k : n - WINDOW + 1 + k]
    cuts = np.nonzero((rolled >> np.uint32(7)) & np.uint32(AVERAGE - 1) == 0)[0] + WINDOW
    ends, at = [], 0
    for c in [*cuts.tolist(), n]:
        while c - at > MOST:
            at += MOST
            ends.append(at)
        if c - at >= LEAST and c < n:
            ends.append(at := c)
    return [*ends, n] if not ends or ends[-1] < n else ends


def name_of(payload: bytes) -> bytes:
    return hashlib.blake2b(payload, digest_size=16).digest()


def root_of(names: list[bytes]) -> bytes:
    return hashlib.sha256(b"".join(names)).digest()


_OBJECT = pa.schema([("row", pa.int64()), ("doc_id", pa.int64()), ("seq", pa.int32()), ("n", pa.int32()), ("name", pa.binary()), ("payload", pa.binary()), ("root", pa.binary())])
_OBJECT_DDL = "row long, doc_id long, seq int, n int, name binary, payload binary, root binary"


def _chunked(path: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tool, seen, older = encoder(path), set(), set()
        for batch in gathered(batches, 2):
            cols: list[list] = [[] for _ in _OBJECT]
            for row, doc_id, ids in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), tool.encode(batch.column(2))):
                at, names, own = 0, [], []
                for end in boundaries(ids):
                    payload = ids[at:end].tobytes()
                    names.append(name_of(payload))
                    new = names[-1] not in seen and names[-1] not in older
                    seen.add(names[-1])
                    own.append((end - at, payload if new else None))
                    at = end
                root = root_of(names)
                for seq, (name, (n, payload)) in enumerate(zip(names, own)):
                    for c, x in zip(cols, (row, doc_id, seq, n, name, payload, root if seq == 0 else None)):
                        c.append(x)
                if len(seen) > SEEN:
                    seen, older = set(), seen
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, _OBJECT)], schema=_OBJECT)

    return run


def _stored_once(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of the payloads of a name, which all meet in one task, the first stays. Holds the names of one task's payloads."""
    _encoders.clear()  # a worker that has encoded before gives its memory back
    seen: set[bytes] = set()
    for batch in batches:
        names, has = batch.column(4).to_pylist(), batch.column(5).is_valid().to_pylist()
        keep = []
        for name, x in zip(names, has):
            keep.append(x and name not in seen)
            if x:
                seen.add(name)
        payload = pc.if_else(pa.array(keep, pa.bool_()), batch.column(5), pa.scalar(None, pa.binary()))
        yield pa.RecordBatch.from_arrays([*batch.columns[:5], payload, batch.column(6)], schema=_OBJECT)


def write_store(docs: DataFrame, path: str, tokenizer: str, text: str = "text", doc_id: str = "doc_id") -> None:
    """Encodes docs and writes a store at path; the manifest comes last. Executors collect their garbage before the texts and
    before the objects are read, as the heap that a job leaves behind would stand beside the workers of the next."""
    spark = docs.sparkSession
    give_back_heaps(spark)
    rows = docs.select(F.monotonically_increasing_id().alias("row"), F.col(doc_id).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text"))
    made = map_arrow(rows, _chunked(tokenizer), _OBJECT_DDL)
    key = F.when(F.col("payload").isNotNull(), F.xxhash64("name")).otherwise(F.xxhash64("row", "seq"))
    dealt = made.repartition(key)
    with arrow_batches(spark):
        map_arrow(dealt, _stored_once, _OBJECT_DDL).write.parquet(f"{path}/objects")
    give_back_heaps(spark)
    _index(spark, path, encoder(tokenizer).width)


#: CRC-32 of zlib, reflected: its polynomial.
_POLY = 0xEDB88320


def _times(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Products of reflected polynomials modulo the CRC's, pair by pair."""
    out, b = np.zeros_like(b), b.copy()
    for bit in range(31, -1, -1):
        out ^= np.where((a >> np.uint32(bit)) & np.uint32(1), b, np.uint32(0))
        b = np.where(b & np.uint32(1), (b >> np.uint32(1)) ^ np.uint32(_POLY), b >> np.uint32(1))
    return out


def _shift_tables() -> list[np.ndarray]:
    """For each byte of a length n its factor of x^(8n), so that a length is a product of a few table entries."""
    power, tables = np.array([1 << 23], dtype=np.uint32), []  # x^8, reflected
    for _ in range(5):
        table = np.full(256, 1 << 31, dtype=np.uint32)
        for k in range(1, 256):
            table[k] = _times(table[k - 1 : k], power)[0]
        tables.append(table)
        power = _times(table[255:], power)
    return tables


_SHIFTS = _shift_tables()


def crc_combined(crcs: np.ndarray, sizes: np.ndarray, begins: np.ndarray) -> np.ndarray:
    """CRC-32 of concatenations from CRCs and bytes of their parts, which stand in turn; begins: first part of each."""
    crcs, sizes = crcs.astype(np.uint32), sizes.astype(np.int64)
    total = np.cumsum(sizes)
    ends = np.append(begins[1:], len(crcs)) - 1
    after = np.repeat(total[ends], np.diff(np.append(begins, len(crcs)))) - total
    for k, table in enumerate(_SHIFTS):
        digit = (after >> (8 * k)) & 255
        some = digit > 0
        crcs[some] = _times(table[digit[some]], crcs[some])
    return np.bitwise_xor.reduceat(crcs, begins)


def _checked_chunks(width: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            names, crcs = batch.column(0).to_pylist(), []
            for name, payload in zip(names, batch.column(1).to_pylist()):
                if name_of(payload) != name:
                    raise ValueError(f"chunk {name.hex()} does not match its name")
                crcs.append(zlib.crc32(np.frombuffer(payload, dtype=f"<u{width}").astype("<u4").tobytes()))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(crcs, pa.int64())], names=["_name", "crc"])

    return run


def _checked_documents(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        if not batch.num_rows:
            continue
        parts = batch.column(2)
        begins = parts.offsets.to_numpy().astype(np.int64)
        begins, own = begins - begins[0], parts.flatten()
        sizes, names = own.field("n").to_numpy().astype(np.int64), own.field("name").to_pylist()
        for a, b, root in zip(begins[:-1].tolist(), begins[1:].tolist(), batch.column(3).to_pylist()):
            if root_of(names[a:b]) != root:
                raise ValueError("a document's chunks do not match its root")
        crcs = crc_combined(own.field("crc").to_numpy(), 4 * sizes, begins[:-1])
        arrays = [batch.column(0), batch.column(1), pa.array(np.add.reduceat(sizes, begins[:-1])), pa.array(crcs.astype(np.int64)), batch.column(3)]
        yield pa.RecordBatch.from_arrays(arrays, names=["row", "doc_id", "n_tokens", "ids_crc32", "root"])


def recipes(spark: SparkSession, path: str, width: int) -> DataFrame:
    """(row, doc_id, n_tokens, ids_crc32, root) of each document, from the objects, which are verified."""
    objects = spark.read.parquet(f"{path}/objects")
    chunks = map_arrow(objects.filter(F.col("payload").isNotNull()).select("name", "payload"), _checked_chunks(width), "_name binary, crc long")
    parts = objects.select("row", "doc_id", "seq", "n", "name", "root").join(chunks, F.col("name") == F.col("_name"))
    lists = parts.groupBy("row").agg(F.first("doc_id").alias("doc_id"), F.sort_array(F.collect_list(F.struct("seq", "n", "name", "crc"))).alias("parts"), F.max("root").alias("root"))
    return map_arrow(lists.select("row", "doc_id", "parts", "root"), _checked_documents, "row long, doc_id long, n_tokens long, ids_crc32 long, root binary")


def _tree(documents: DataFrame) -> DataFrame:
    """(level, node, n_docs, n_tokens, hash): the inner nodes of the hash tree over documents in the order of their numbers."""
    text = [F.coalesce(F.col(c).cast("string"), F.lit("-")) for c in ("no", "doc_id", "start", "n_tokens", "ids_crc32")]
    leaf = F.sha2(F.concat_ws("|", *text, F.hex("root")), 256)

    def above(nodes: DataFrame, level: int) -> DataFrame:
        ordered = F.sort_array(F.collect_list(F.struct("node", "hash")))
        up = nodes.groupBy(F.floor(F.col("node") / FAN).alias("up")).agg(ordered.alias("below"), F.sum("n_docs").alias("n_docs"), F.sum("n_tokens").alias("n_tokens"))
        digest = F.sha2(F.array_join(F.transform("below", lambda x: F.concat_ws(":", x["node"].cast("string"), x["hash"])), "|"), 256)
        return up.select(F.lit(level).alias("level"), F.col("up").cast("long").alias("node"), "n_docs", "n_tokens", digest.alias("hash"))

    first = written(above(documents.select(F.col("no").alias("node"), leaf.alias("hash"), F.lit(1).cast("long").alias("n_docs"), "n_tokens"), 1), "store-tree")
    n, level, now, out = first.count(), 1, first, first
    while n > 1:
        n, level = math.ceil(n / FAN), level + 1
        now = above(now, level)
        out = out.unionByName(now)
    return out


def _index(spark: SparkSession, path: str, width: int) -> None:
    """Writes the table of documents in ascending doc_id order, then the manifest."""
    found = written(recipes(spark, path, width), "store-documents")
    order = [F.col("doc_id").asc_nulls_first(), F.col("row").asc()]
    ranged = written(found.repartitionByRange(*order).withColumn("part", F.spark_partition_id()), "store-ranges")
    sums = ranged.groupBy("part").agg(F.count("*").alias("n_docs"), F.sum("n_tokens").alias("n_tokens"))
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # a row for each file
    starts = sums.select(F.col("part").alias("_part"), *[F.coalesce(F.sum(c).over(before), F.lit(0)).alias(f"_{c}") for c in ("n_docs", "n_tokens")])
    inside = Window.partitionBy("part").orderBy(*order)
    run = F.coalesce(F.sum("n_tokens").over(inside.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    placed = ranged.withColumns({"_run": run, "_no": F.row_number().over(inside) - 1}).join(F.broadcast(starts), F.col("part") == F.col("_part"))
    placed = placed.select("part", (F.col("_n_docs") + F.col("_no")).alias("no"), "doc_id", (F.col("_n_tokens") + F.col("_run")).alias("start"), "n_tokens", "ids_crc32", "root")
    placed.write.parquet(f"{path}/documents")
    nodes = _tree(spark.read.parquet(f"{path}/documents"))
    empty = spark.range(1).select(F.lit(0).alias("level"), F.lit(0).cast("long").alias("node"), *[F.lit(0).cast("long").alias(c) for c in ("n_docs", "n_tokens")], F.sha2(F.lit(""), 256).alias("hash"))
    (empty if nodes.isEmpty() else nodes).withColumn("width", F.lit(width)).coalesce(1).write.parquet(f"{path}/manifest")


class Damaged(ValueError):
    """A store whose files do not agree with its manifest."""


def documents(spark: SparkSession, path: str) -> DataFrame:
    """The table of documents, checked against the hash tree of the manifest."""
    found = spark.read.parquet(f"{path}/documents")
    told = spark.read.parquet(f"{path}/manifest").filter("level > 0").select(*[F.col(c).alias(f"_{c}") for c in ("level", "node", "n_docs", "n_tokens", "hash")])
    made = _tree(found)
    both = made.join(told, (F.col("level") == F.col("_level")) & (F.col("node") == F.col("_node")), "full_outer")
    same = [F.col(c).eqNullSafe(F.col(f"_{c}")) for c in ("level", "n_docs", "n_tokens", "hash")]
    if not both.filter(~(same[0] & same[1] & same[2] & same[3])).isEmpty():
        raise Damaged(f"documents of {path} do not match its manifest")
    return found


def verify(spark: SparkSession, path: str) -> None:
    """Checks a whole store: documents against the tree, chunks against names, recipes against documents. Raises Damaged, or
    fails in the task that meets a damaged chunk."""
    own = ["doc_id", "n_tokens", "ids_crc32", "root"]
    a, b = documents(spark, path).select(*own), recipes(spark, path, _width(spark, path)).select(*own)
    if not (a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()):
        raise Damaged(f"objects of {path} do not match its documents")


def _width(spark: SparkSession, path: str) -> int:
    return spark.read.parquet(f"{path}/manifest").select("width").first()[0]


def stored_documents(docs: DataFrame, tokenizer: str, path: str | None = None) -> DataFrame:
    """Writes docs to a store and returns what its files say: doc_id, start, n_tokens, ids_crc32."""
    path = path or new_path(docs.sparkSession, "token-store")
    write_store(docs, path, tokenizer)
    return documents(docs.sparkSession, path).select("doc_id", "start", "n_tokens", "ids_crc32")


def read_ids(spark: SparkSession, path: str) -> DataFrame:
    """(doc_id, ids binary: little-endian unsigned 32-bit) of each document, put together from its chunks."""
    width = _width(spark, path)
    objects = spark.read.parquet(f"{path}/objects")
    chunks = objects.filter(F.col("payload").isNotNull()).select(F.col("name").alias("_name"), F.col("payload").alias("bytes"))
    parts = objects.select("row", "doc_id", "seq", "name").join(chunks, F.col("name") == F.col("_name"))
    lists = parts.groupBy("row").agg(F.first("doc_id").alias("doc_id"), F.sort_array(F.collect_list(F.struct("seq", "bytes"))).alias("parts"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = [np.frombuffer(b"".join(p["bytes"] for p in parts), dtype=f"<u{width}").astype("<u4").tobytes() for parts in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(ids, pa.binary())], names=["doc_id", "ids"])

    return map_arrow(lists.select("doc_id", "parts"), run, "doc_id long, ids binary")
