"""Byte-level BPE encoding and decoding by recursive DuckDB queries inside each partition.

A batch's distinct words go into DuckDB as token-position rows. A recursive query joins the positions of each word with the
merge table, contracts the leftmost pair of lowest rank, and runs until no pair is left; a word that is a token itself needs
no step. Words are matches of the tokenizer's pattern; texts are put together from the ids of their words. Decoding is a second
query over the ids of whole texts: each is joined with the vocabulary, and an ordered aggregation puts their bytes together.

Style: mapInArrow; there is no shuffle. Texts go through in parts of some megabytes; what is kept from one part to the next are
the merge table, the vocabulary and the ids of a bounded number of short words, so memory is bounded by the longest text.

Defined cases. Null or empty text: no ids, and the empty string's digests. Words longer than LONG_WORD bytes, on which a
contraction a step would be quadratic, are contracted with a heap, by the same rule. Repeated rows are encoded alike. An
empty table gives an empty table. Extra columns pass through `encode`; columns named ids or decoded are replaced.
"""

from __future__ import annotations

import base64
import contextlib
import hashlib
import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .pieces import Known, cut, lines_of, put_together, slices
from .shared import map_arrow

#: Bytes of a word from which the heap is used, and words of one recursive query.
LONG_WORD = 256
WORDS = 15_000
#: Bytes of texts encoded at a time.
BATCH_BYTES = 1_000_000

#: The recursion. Rows: a word's tokens. Each step finds the word's best pair (rank above, position below) and contracts it.
CONTRACT = """
WITH RECURSIVE b AS (
  SELECT wid, list(tok ORDER BY pos) AS toks, false AS done FROM tokens GROUP BY wid
  UNION ALL
  SELECT b.wid,
    CASE WHEN h.best IS NULL THEN b.toks
      ELSE list_concat(list_append(b.toks[:(h.best & 65535) - 1], h.best >> 16), b.toks[(h.best & 65535) + 2:]) END,
    h.best IS NULL
  FROM b LEFT JOIN (
    SELECT wid, min((m.made << 16) | i) AS best
    FROM (SELECT wid, unnest(toks) AS a, unnest(toks[2:]) AS z, unnest(range(1, len(toks) + 1)) AS i FROM b WHERE NOT done) AS p
    JOIN merges AS m ON m.pair = p.a * 65536 + p.z
    GROUP BY wid) AS h ON h.wid = b.wid
  WHERE NOT b.done
)
SELECT wid, toks FROM b WHERE done ORDER BY wid
"""
JOIN_BYTES = """
SELECT t.wid, string_agg(v.shown, '' ORDER BY t.pos) AS shown FROM tokens AS t JOIN vocabulary AS v ON v.id = t.tok GROUP BY t.wid ORDER BY t.wid
"""
#: A byte is shown to DuckDB as the character of its number, but for the zero byte, which strings do not hold well.
ZERO = chr(256)


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}


class Codec:
    """Encoder and decoder over one rank file; one per worker process."""

    def __init__(self, path: str, pattern: str) -> None:
        import duckdb
        import regex

        self.ranks = read_ranks(path)
        self.match = regex.compile(pattern).findall
        self.of_byte = np.array([self.ranks[bytes([b])] for b in range(256)], dtype=np.int64)
        pair, made = [], []
        for token, rank in self.ranks.items():
            for k in range(1, len(token)):
                a, z = self.ranks.get(token[:k]), self.ranks.get(token[k:])
                if a is not None and z is not None:
                    pair.append(a * 65536 + z)
                    made.append(rank)
        self.db = duckdb.connect(config={"threads": 1, "memory_limit": "300MB"})
        self.db.execute("SET temp_directory = ''")
        self.db.execute("SET allocator_flush_threshold = '1MB'")
        self._table("merges", pa.table({"pair": pa.array(pair, pa.int64()), "made": pa.array(made, pa.int64())}))
        shown = [t.decode("latin-1").replace("\x00", ZERO) for t in self.ranks]
        self._table("vocabulary", pa.table({"id": pa.array(list(self.ranks.values()), pa.int64()), "shown": shown}))
        self.tokens, self.rank_of = pa.array(list(self.ranks), pa.binary()), np.array(list(self.ranks.values()), dtype=np.int64)
        self.known = Known(100_000)

    def _table(self, name: str, rows: pa.Table) -> None:
        self.db.register("_rows", rows)
        self.db.execute(f"CREATE TABLE {name} AS SELECT * FROM _rows")
        self.db.unregister("_rows")

    def _query(self, sql: str, wid: np.ndarray, tok: np.ndarray) -> pa.Table:
        self.db.register("tokens", pa.table({"wid": wid, "pos": np.arange(len(tok)), "tok": tok}))
        out = self.db.sql(sql).to_arrow_table()
        self.db.unregister("tokens")
        return out

    def contract(self, words: pa.BinaryArray) -> pa.ListArray:
        """Token ids of each word, by the recursive query."""
        sizes = pc.binary_length(words).to_numpy()
        raw = np.frombuffer(pc.binary_join(pa.ListArray.from_arrays(pa.array([0, len(words)], pa.int32()), words), b"")[0].as_buffer(), dtype=np.uint8)
        return self._query(CONTRACT, np.repeat(np.arange(len(words)), sizes), self.of_byte[raw]).column("toks").combine_chunks()

    def contract_long(self, word: bytes) -> np.ndarray:
        """The same for one long word, with a heap of pairs by rank and place."""
        n = len(word)
        tok, after, before, alive = self.of_byte[np.frombuffer(word, dtype=np.uint8)].tolist(), list(range(1, n + 1)), list(range(-1, n - 1)), [True] * n
        text = [word[i : i + 1] for i in range(n)]
        heap = [(r, i, text[i], text[i + 1]) for i in range(n - 1) if (r := self.ranks.get(text[i] + text[i + 1])) is not None]
        heapq.heapify(heap)
        while heap:
            r, i, a, z = heapq.heappop(heap)
            j = after[i]
            if not alive[i] or j >= n or text[i] != a or text[j] != z:
                continue
            text[i], tok[i], alive[j], after[i] = a + z, r, False, after[j]
            if after[i] < n:
                before[after[i]] = i
            for p, q in ((before[i], i), (i, after[i])):
                if p >= 0 and q < n and (s := self.ranks.get(text[p] + text[q])) is not None:
                    heapq.heappush(heap, (s, p, text[p], text[q]))
        return np.array([t for t, x in zip(tok, alive) if x], dtype=np.int64)

    def encode_words(self, words: pa.BinaryArray) -> pa.ListArray:
        """Ids of each of some distinct words."""
        place = pc.index_in(words, value_set=self.tokens)
        known = place.is_valid().to_numpy(zero_copy_only=False)
        long = ~known & (pc.binary_length(words).to_numpy() > LONG_WORD)
        hard = np.nonzero(~known & ~long)[0]
        parts = [pa.ListArray.from_arrays(pa.array(np.arange(known.sum() + 1, dtype=np.int32)), pa.array(self.rank_of[place.drop_null().to_numpy()]))]
        for k in range(0, len(hard), WORDS):
            parts.append(self.contract(words.take(pa.array(hard[k : k + WORDS]))))
        parts += [pa.array([self.contract_long(words[i].as_py())], pa.list_(pa.int64())) for i in np.nonzero(long)[0].tolist()]
        order = np.concatenate((np.nonzero(known)[0], hard, np.nonzero(long)[0]))
        back = np.empty(len(words), dtype=np.int64)
        back[order] = np.arange(len(words))
        return pa.concat_arrays([p.cast(pa.list_(pa.int64())) for p in parts]).take(pa.array(back))

    def encode_texts(self, texts: pa.Array) -> list[np.ndarray]:
        """The ids of each whole text."""
        made = cut(texts)
        found: list[str] = []
        for line in lines_of(made.bodies) if len(made.bodies) else []:
            found += self.match(line)
        begins = np.nonzero(pc.starts_with(pa.array(found, pa.string()), " ").to_numpy(zero_copy_only=False))[0]
        rest = [self.match(x) for x in [*made.heads.to_pylist(), *(texts[k].as_py() for k in made.whole.tolist())]]
        ends = np.concatenate((begins[1:] if len(begins) else begins, [len(found)] if len(begins) else [], len(found) + np.cumsum([len(x) for x in rest]))).astype(np.int64)
        for x in rest:
            found += x
        words = pa.array(found, pa.string()).dictionary_encode()
        lists = self.known.ids_of(words.dictionary.cast(pa.binary()), self.encode_words).take(words.indices)
        at = lists.offsets.to_numpy()
        at = (at - at[0])[np.concatenate(([0], ends))].astype(np.int32)
        n = len(made.bodies) + len(made.heads)
        ids = lists.flatten()
        instead = {k: ids[int(a) : int(b)].to_numpy() for k, a, b in zip(made.whole.tolist(), at[n:-1], at[n + 1 :])}
        return put_together(pa.ListArray.from_arrays(pa.array(at[: n + 1]), ids), made, instead)

    def decode_texts(self, ids: list[np.ndarray]) -> list[bytes]:
        """The bytes of each sequence of ids, by ordered aggregation."""
        out = [b""] * len(ids)
        sizes = np.array([len(x) for x in ids], dtype=np.int64)
        if not sizes.sum():
            return out
        found = self._query(JOIN_BYTES, np.repeat(np.arange(len(ids)), sizes), np.concatenate(ids).astype(np.int64))
        for k, x in zip(found.column("wid").to_pylist(), found.column("shown").to_pylist(), strict=True):
            out[k] = x.replace(ZERO, "\x00").encode("latin-1")
        return out


@contextlib.contextmanager
def codec(path: str, pattern: str) -> Iterator[Codec]:
    """A codec for the length of a task; its database goes with it, as a worker that waits for the next task should hold little."""
    tool = Codec(path, pattern)
    try:
        yield tool
    finally:
        tool.db.close()


def public_files(name: str = "byte_bpe_50k.tiktoken") -> tuple[str, str]:
    """Path and pattern of a public tokenizer."""
    from tastegrid import _tokenizer_assets

    return _tokenizer_assets.path(name), _tokenizer_assets.PATTERN


def encode(docs: DataFrame, ranks_path: str, pattern: str, text: str = "text") -> DataFrame:
    """docs with ids (array of int) and decoded (binary: the decoded ids)."""
    rest = docs.drop("ids", "decoded")
    at = rest.columns.index(text)
    schema = T.StructType([*rest.schema.fields, T.StructField("ids", T.ArrayType(T.IntegerType())), T.StructField("decoded", T.BinaryType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        with codec(ranks_path, pattern) as tool:
            for some in (part for batch in batches for part in slices(batch, at, BATCH_BYTES)):
                ids = tool.encode_texts(some.column(at))
                offsets = np.concatenate(([0], np.cumsum([len(x) for x in ids]))).astype(np.int32)
                arrays = [pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate(ids).astype(np.int32))), pa.array(tool.decode_texts(ids), pa.binary())]
                yield pa.RecordBatch.from_arrays([*some.columns, *arrays], names=[*some.schema.names, "ids", "decoded"])

    return map_arrow(rest, run, schema)


def digests(docs: DataFrame, ranks_path: str, pattern: str, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256) of each document's encoding and decoding."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sha = lambda x: hashlib.sha256(x).hexdigest()
        with codec(ranks_path, pattern) as tool:
            for some in (part for batch in batches for part in slices(batch, 1, BATCH_BYTES)):
                ids = tool.encode_texts(some.column(1))
                arrays = [pa.array([len(x) for x in ids], pa.int64()), pa.array([sha(x.astype("<u4")) for x in ids], pa.string()), pa.array([sha(x) for x in tool.decode_texts(ids)], pa.string())]
                yield pa.RecordBatch.from_arrays([some.column(0), *arrays], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    narrow = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text"))
    return map_arrow(narrow, run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def decode(tokens: DataFrame, ranks_path: str, pattern: str, ids: str = "ids") -> DataFrame:
    """tokens with decoded (binary), from an array column of ids (null: empty)."""
    rest = tokens.drop("decoded")
    at = rest.columns.index(ids)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        with codec(ranks_path, pattern) as tool:
            for batch in batches:
                raw = [np.array(x or [], dtype=np.int64) for x in batch.column(at).to_pylist()]
                yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(tool.decode_texts(raw), pa.binary())], names=[*batch.schema.names, "decoded"])

    return map_arrow(rest, run, T.StructType([*rest.schema.fields, T.StructField("decoded", T.BinaryType())]))
