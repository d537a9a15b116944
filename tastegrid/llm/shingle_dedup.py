"""Near-dedup by similarity, by operator 5's method (SimHash, byte-position index, count filtering) with wider fingerprints: documents whose sets of
five-word shingles have a Jaccard similarity of 0.8 or more are linked, and one document of each component stays.

Operator 5 links fingerprints of 64 bits within 3 bits. At a similarity of 0.8 some 15 % of the bits of a SimHash differ (the
angle between two such sets is 27 degrees at most), ten of 64, so one fingerprint and so small a distance cannot tell such pairs.
Here a document has GROUPS fingerprints of 64 bits, each bit the sign of the set's sum over random hyperplanes, and the index
keeps lists for all choices of KEYED of the 8 positional bytes of a fingerprint, as operator 5's does. Members of a list that
differ in NEAR_BITS of the 64 bits or fewer are candidates. The positional bytes that a candidate pair shares are tallied over all
fingerprints, pairs that reach LEAST_SHARED of POSITIONS are retained, and these are verified by counting the shingles that the
two whole sets share, so no link is an estimate. A pair at exactly 0.8 is a candidate under a given fingerprint with a chance of
0.34, under none of them with one of 6 in 100 million, and misses the count more rarely still (by the binomial; folding, see
`folded`, shifts the angle a little, 7 in a million at three standard deviations); a closer pair more rarely.

The lists of a fingerprint are kept in memory by one task, which sorts its members once for each choice. A task holds LONGEST
members at a time; of a larger table the lists are dealt to tasks by the first byte of their choice. What a task hands on is the
components of its candidates, a cell each. Lists of over PAIRWISE members are a part of one cell without a comparison.

Equal texts are one node. Only texts that are in a retained pair are read again and their sets compared. No cell is compared pair by
pair: all members are compared with one of them, the smallest first, and in further rounds one by hash, another in each cell,
wherever a cell still holds members of several components. That ties copies together, and chains of copies. What is left are
nodes that meet others without being like them, as texts that share a passage do. They are compared through their rarest
shingles: two sets that are similar enough share one among the 1 + 20 % that are rarest in these nodes, as what is common to
many stands at the end of that order. So the rest is exact, too, and a passage that many texts share makes no pairs. Where many
nodes still share a rare shingle, being almost alike, one task counts what all of them share by a matrix product and gives the
links alone; it holds HELD nodes of a list at most, and longer lists are compared block by block.

Style: fingerprints, tallies and verification by mapInArrow with numpy, the rest DataFrames.

Defined cases. Words are split at white space and ASCII letters are lowered. Fewer than 5 words: one shingle, the whole
sequence. Null or empty text: one shingle of its own, linked with its like only. A null doc_id takes part and ranks last. Repeated rows are one
node, and one of them stays. An empty table gives an empty table. Extra columns, whatever their names, are kept.
"""

from __future__ import annotations

import functools
from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .components import connected_components
from .shared import discard, losers, map_arrow, row_keys, small_enough, without, written
from .simhash import _forest, shingle_hashes

SHINGLE = 5
SEED = 42
#: Least similarity as a fraction; fingerprints of 64 bits and all their positional bytes; bytes that a pair must share. At 0.8 a
#: pair shares 86 on average with a standard deviation of 8, at 0.5 26 with one of 5.
LEAST = (4, 5)
GROUPS = 40
POSITIONS = 8 * GROUPS
LEAST_SHARED = 40
#: Coordinates that a set is folded to before it is multiplied by the hyperplanes, and sets multiplied at a time.
DIMENSIONS, ROWS = 2048, 256
#: Positions of a list's key, the choices of so many, and bits of a fingerprint in which candidates of a list may differ.
KEYED = 3
CHOICES = list(combinations(range(8), KEYED))
NEAR_BITS = 10
#: Members of a list up to which its pairs are compared, and members that a task holds.
PAIRWISE, LONGEST = 64, 1 << 20
#: Rounds of comparing with a member of each cell by hash, after the round with the smallest.
ROUNDS = 1
#: Nodes of a rare shingle's list up to which their pairs are made, nodes of longer lists that a task holds, and shingles that it
#: counts at a time.
SHORT_LIST, HELD, COLUMNS = 16, 1500, 4096
#: Nodes of candidate pairs up to which they are broadcast to find their texts.
BROADCAST_NODES = 1_000_000

#: The set of a text without words.
NO_WORD = np.zeros(1, dtype=np.uint64)


def shingles(text: str | None) -> np.ndarray:
    """The hashes of a text's shingles, distinct and sorted."""
    parts = [np.unique(h) for h in shingle_hashes(text, SHINGLE, SEED)]
    return np.unique(np.concatenate(parts)) if parts else NO_WORD


def folded(hashes: np.ndarray) -> np.ndarray:
    """The set as a vector of DIMENSIONS coordinates: each shingle adds 1 or -1 to one of them. Angles stay, but for an error with
    a standard deviation of (1 - cosine squared) / sqrt(DIMENSIONS) in the cosine."""
    sign = 1.0 - 2.0 * ((hashes >> np.uint64(11)) & np.uint64(1)).astype(np.float64)
    return np.bincount((hashes & np.uint64(DIMENSIONS - 1)).astype(np.int64), weights=sign, minlength=DIMENSIONS).astype(np.float32)


@functools.lru_cache(maxsize=1)
def _hyperplanes() -> np.ndarray:
    return np.random.default_rng(SEED).standard_normal((DIMENSIONS, 8 * POSITIONS), dtype=np.float32)


def positional_bytes(vectors: np.ndarray) -> bytes:
    """The positional bytes of folded sets, POSITIONS for each: a bit is set where the sum over its hyperplane is above zero."""
    return np.packbits(vectors.reshape(-1, DIMENSIONS) @ _hyperplanes() > 0, axis=1).tobytes()


least_values = folded  # the name that the test of the count goes by


def _signed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (id, node, text) in; the size of each set and its positional bytes out."""
    for batch in batches:
        for k in range(0, batch.num_rows, ROWS):
            part = batch.slice(k, ROWS)
            n, vectors = [], np.zeros((part.num_rows, DIMENSIONS), dtype=np.float32)
            for r, t in enumerate(part.column(2)):
                found = shingles(t.as_py())
                n.append(len(found))
                vectors[r] = folded(found)
            marks = pa.FixedSizeBinaryArray.from_buffers(pa.binary(POSITIONS), part.num_rows, [None, pa.py_buffer(positional_bytes(vectors))])
            yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(n, pa.int32()), marks.cast(pa.binary())], names=["id", "node", "n", "marks"])


def _dealt(parts: int):
    """Rows (node, n, marks) in; for each cell of the index the members that it gets from a batch, packed. A cell is a fingerprint
    where parts is 1; else a fingerprint, the first position of a choice, and a part of the values of that byte."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            node, n = (batch.column(k).to_numpy(zero_copy_only=False) for k in range(2))
            marks = np.frombuffer(b"".join(batch.column(2).to_pylist()), dtype=np.uint8).reshape(-1, GROUPS, 8)
            out = []
            for g in range(GROUPS):
                own = np.ascontiguousarray(marks[:, g])
                fp = own.view(np.uint64).ravel()
                if parts == 1:
                    out.append((g, node.tobytes(), n.tobytes(), fp.tobytes()))
                    continue
                for p in range(8 - KEYED + 1):
                    part = own[:, p].astype(np.int64) * parts >> 8
                    for x in np.unique(part).tolist():
                        at = part == x
                        out.append(((g * 8 + p) * 256 + x, node[at].tobytes(), n[at].tobytes(), fp[at].tobytes()))
            cell, *packed = zip(*out)
            yield pa.RecordBatch.from_arrays([pa.array(cell, pa.int64()), *(pa.array(x, pa.binary()) for x in packed)], names=["cell", "nodes", "sizes", "fps"])

    return run


def candidates(fp: np.ndarray, choices: list[tuple[int, ...]]) -> tuple[np.ndarray, np.ndarray]:
    """Numbers (i, j) of members that meet in a list of one of the choices and are near enough there. Of a long list, the first
    member with all others."""
    count = np.uint64(32)
    byte = [(fp >> np.uint64(8 * p)) & np.uint64(0xFF) for p in range(8)]
    numbers = np.arange(len(fp), dtype=np.uint64)
    found = [np.zeros(0, dtype=np.int64)]
    for c in choices:
        key = byte[c[0]]
        for p in c[1:]:
            key = (key << np.uint64(8)) | byte[p]
        key = np.sort((key << count) | numbers)
        value, who = key >> count, (key & np.uint64(0xFFFFFFFF)).astype(np.int64)
        begin = np.concatenate(([0], np.nonzero(value[1:] != value[:-1])[0] + 1))
        size = np.diff(np.append(begin, len(value)))
        for b, s in zip(begin[size > PAIRWISE].tolist(), size[size > PAIRWISE].tolist()):
            found.append((who[b] << 32) | who[b + 1 : b + s])
        short = (size > 1) & (size <= PAIRWISE)
        at, end = begin[short], (begin + size)[short]
        last = np.repeat(end, end - at)
        at = np.arange(len(last)) + np.repeat(at - np.concatenate(([0], np.cumsum(end - at)[:-1])), end - at) if len(at) else at
        lag = 1
        while len(at):
            at, last = at[at + lag < last], last[at + lag < last]
            i, j = who[at], who[at + lag]
            near = np.bitwise_count(fp[i] ^ fp[j]) <= NEAR_BITS
            found.append((i[near] << 32) | j[near])
            lag += 1
    pairs = np.unique(np.concatenate(found))
    return pairs >> 32, pairs & 0xFFFFFFFF


def component_roots(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The smallest member that each of n members reaches."""
    root = np.arange(n)
    while True:
        x, y = root[a], root[b]
        open_ = x != y
        if not open_.any():
            return root
        np.minimum.at(root, np.maximum(x, y)[open_], np.minimum(x, y)[open_])
        while (root != root[root]).any():
            root = root[root]


def _cells(parts: int):
    """Sorted rows of `_dealt` in; (band, node, n) out: the members of each component of a cell's candidates, under one number."""

    def members(cell: int, held: list[tuple]) -> pa.RecordBatch:
        node, n, fp = (np.concatenate([np.frombuffer(x[k].as_buffer(), dtype=kind) for x in held]) for k, kind in enumerate((np.int64, np.int32, np.uint64)))
        root = component_roots(len(node), *candidates(fp, CHOICES if parts == 1 else [c for c in CHOICES if c[0] == cell // 256 % 8]))
        at = np.nonzero(np.bincount(root, minlength=len(root))[root] > 1)[0]
        return pa.RecordBatch.from_arrays([pa.array((cell << 32) + root[at]), pa.array(node[at]), pa.array(n[at])], names=["band", "node", "n"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held = None, []
        for batch in batches:
            for cell, *packed in zip(batch.column(0).to_pylist(), *(batch.column(k) for k in (1, 2, 3))):
                if cell != now:
                    if held:
                        yield members(now, held)
                    now, held = cell, []
                held.append(packed)
        if held:
            yield members(now, held)

    return run


def near_cells(nodes: DataFrame, longest: int) -> DataFrame:
    """(band, node, n): cells of nodes that may be near, two members or more in each. nodes: (node, n, marks), distinct."""
    parts, n = 1, nodes.count()
    while parts < 256 and n > parts * longest:
        parts *= 2
    dealt = map_arrow(nodes.select("node", "n", "marks"), _dealt(parts), "cell long, nodes binary, sizes binary, fps binary")
    return map_arrow(dealt.repartition("cell").sortWithinPartitions("cell"), _cells(parts), "band long, node long, n int")


def _tallied(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (a, b, marks of a, marks of b) in; the pairs that share LEAST_SHARED bytes or more out."""
    for batch in batches:
        if batch.num_rows:
            x, y = (np.frombuffer(b"".join(batch.column(k).to_pylist()), dtype=np.uint8).reshape(-1, POSITIONS) for k in (2, 3))
            enough = (x == y).sum(axis=1) >= LEAST_SHARED
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], names=["a", "b"]).filter(pa.array(enough))


def _sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (node, text) in, (node, hashes) out."""
    for batch in batches:
        hashes = [shingles(t.as_py()).tobytes() for t in batch.column(1)]
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(hashes, pa.binary())], names=["node", "hashes"])


def _opened(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (node, hashes) in, (node, n, shingle) out."""
    for batch in batches:
        for node, hashes in zip(batch.column(0), batch.column(1)):
            own = np.frombuffer(hashes.as_buffer(), dtype=np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(own), node.as_py())), pa.array(np.full(len(own), len(own), dtype=np.int32)), pa.array(own)], names=["node", "n", "shingle"])


def similar_pairs(sets: list[np.ndarray], n: np.ndarray, roots: np.ndarray) -> np.ndarray:
    """Numbers (i, j) of sets of different components that are similar enough; a spanning forest of them. n: sizes of the whole
    sets, of which those given may lack what no other has."""
    p, q = LEAST
    who, what = np.repeat(np.arange(len(sets)), [len(x) for x in sets]), np.concatenate(sets)
    _, column, times = np.unique(what, return_inverse=True, return_counts=True)
    often = times > 1  # what one set alone has is shared with none
    number = np.cumsum(often) - 1
    who, column = who[often[column]], number[column[often[column]]]
    order = np.argsort(column, kind="stable")
    who, column = who[order], column[order]
    shared = np.zeros((len(sets), len(sets)), dtype=np.float32)
    for k in range(0, int(often.sum()), COLUMNS):
        a, b = np.searchsorted(column, (k, k + COLUMNS))
        part = np.zeros((len(sets), COLUMNS), dtype=np.float32)
        part[who[a:b], column[a:b] - k] = 1
        shared += part @ part.T
    near = ((p + q) * shared >= p * (n[:, None] + n[None, :])) & (roots[:, None] != roots[None, :])
    i, j = np.nonzero(np.triu(near, 1))
    return np.array(_forest(len(sets), i, j), dtype=np.int64).reshape(-1, 2)


def _matched(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sorted rows (shingle, i, j, node, root, n, common shingles) in, links between the nodes of each list (or block of one) out."""
    now, held = None, []

    def links() -> pa.RecordBatch:
        nodes = np.array([x[0] for x in held], dtype=np.int64)
        sizes, roots = (np.array([x[k] for x in held], dtype=np.int64) for k in (2, 1))
        found = nodes[similar_pairs([x[3] for x in held], sizes, roots)] if len(held) > 1 else np.zeros((0, 2), dtype=np.int64)
        return pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(found[:, k])) for k in (0, 1)], names=["a", "b"])

    for batch in batches:
        keys = zip(*(batch.column(k).to_pylist() for k in range(3)))
        for key, node, root, n, common in zip(keys, *(batch.column(k).to_pylist() for k in (3, 4, 5)), batch.column(6)):
            if key != now:
                if held:
                    yield links()
                now, held = key, []
            held.append((node, root, n, common.values.to_numpy()))
    if held:
        yield links()


def _verified(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (a, b, hashes of a, hashes of b) in, links out: the pairs that are similar enough."""
    p, q = LEAST
    for batch in batches:
        near = []
        for x, y in zip(batch.column(2), batch.column(3)):
            x, y = (np.frombuffer(h.as_buffer(), dtype=np.uint64) for h in (x, y))
            shared = len(np.intersect1d(x, y, assume_unique=True))
            near.append((p + q) * shared >= p * (len(x) + len(y)))
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], names=["a", "b"]).filter(pa.array(near, pa.bool_()))


def _joined(pairs: DataFrame, own: DataFrame, column: str) -> DataFrame:
    """pairs with a column of each of their nodes."""
    for s in "ab":
        pairs = pairs.join(own.select(F.col("node").alias(f"_{s}"), F.col(column).alias(f"{column}_{s}")), F.col(s) == F.col(f"_{s}"))
    return pairs.select("a", "b", f"{column}_a", f"{column}_b")


def _links(pairs: DataFrame, nodes: DataFrame, rows: DataFrame) -> DataFrame:
    """(a, b): the pairs of nodes that reach the count of shared bytes and are then found similar enough, over their whole sets."""
    pairs = written(map_arrow(_joined(written(pairs, "shingle-pairs"), nodes, "marks"), _tallied, "a long, b long"), "shingle-retained")
    ends = written(pairs.select(F.explode(F.array("a", "b")).alias("_node")).distinct(), "shingle-nodes")
    met = rows.select("node", "text").join(small_enough(ends, BROADCAST_NODES), F.col("node") == F.col("_node"), "left_semi")
    own = written(map_arrow(met, _sets, "node long, hashes binary").dropDuplicates(["node"]), "shingle-sets")
    out = written(map_arrow(_joined(pairs, own, "hashes"), _verified, "a long, b long"), "shingle-links")
    discard(pairs, ends, own)
    return out


def _similar_sizes() -> Column:
    p, q = LEAST
    return (F.col("a_n") * q >= F.col("b_n") * p) & (F.col("b_n") * q >= F.col("a_n") * p)


def _with_roots(met: DataFrame, roots: DataFrame | None) -> DataFrame | None:
    """The cells (band, node, n, root) that hold nodes of several components, or None if there are none."""
    if roots is None:
        placed = met.withColumn("root", F.col("node"))
        return None if placed.isEmpty() else placed
    placed = met.join(roots.withColumnRenamed("node", "_node"), F.col("node") == F.col("_node"), "left").select("band", "node", "n", F.coalesce("root", "node").alias("root"))
    several = placed.groupBy(F.col("band").alias("_band")).agg(F.min("root").alias("_low"), F.max("root").alias("_high")).filter("_low <> _high").select("_band")
    out = written(placed.join(several, F.col("band") == F.col("_band"), "left_semi"), "shingle-lists-open")
    return None if out.isEmpty() else out


def _led(placed: DataFrame, order: Column) -> DataFrame:
    """(a, b): a member of each cell, the first in some order, with all members of other components and a similar size."""
    leads = placed.groupBy(F.col("band").alias("_band")).agg(F.min(F.struct(order.alias("order"), "node", "n", "root")).alias("a"))
    both = placed.select("band", F.col("node").alias("b_node"), F.col("n").alias("b_n"), F.col("root").alias("b_root")).join(leads, F.col("band") == F.col("_band"))
    both = both.select(F.col("a.node").alias("a_node"), F.col("a.n").alias("a_n"), F.col("a.root").alias("a_root"), "b_node", "b_n", "b_root")
    return both.filter((F.col("a_root") != F.col("b_root")) & _similar_sizes()).select(F.least("a_node", "b_node").alias("a"), F.greatest("a_node", "b_node").alias("b")).distinct()


def _by_rare_shingles(placed: DataFrame, nodes: DataFrame, rows: DataFrame) -> DataFrame:
    """(a, b): links between nodes of different components that share one of their rarest shingles."""
    p, q = LEAST
    open_ = written(placed.select(F.col("node").alias("_node"), "root").distinct(), "shingle-open")
    met = rows.select("node", "text").join(small_enough(open_, BROADCAST_NODES), F.col("node") == F.col("_node"), "left_semi")
    sets = map_arrow(met, _sets, "node long, hashes binary").dropDuplicates(["node"])
    opened = written(map_arrow(sets, _opened, "node long, n int, shingle long"), "shingle-opened")
    counts = written(opened.groupBy(F.col("shingle").alias("_shingle")).agg(F.count("*").alias("f")).filter("f > 1"), "shingle-counts")
    counted = opened.join(counts, F.col("shingle") == F.col("_shingle"), "left").select("node", "n", "shingle", F.coalesce("f", F.lit(1)).alias("f"))
    counted = written(counted, "shingle-counted")
    ranked = counted.withColumn("place", F.row_number().over(Window.partitionBy("node").orderBy("f", "shingle")))
    rare = ranked.filter((F.col("place") <= F.col("n") - F.ceil(F.col("n") * p / q) + 1) & (F.col("f") > 1))
    rare = written(rare.join(open_, F.col("node") == F.col("_node")).select("shingle", "node", "n", "root"), "shingle-rare")
    marks = [F.bit_xor(F.xxhash64("node", F.lit(k))).alias(f"_mark{k}") for k in (1, 2)]
    sizes = rare.groupBy("shingle").agg(F.count("*").alias("members"), F.min("root").alias("_low"), F.max("root").alias("_high"), *marks).filter("_low <> _high")
    sizes = sizes.groupBy("members", "_mark1", "_mark2").agg(F.min("shingle").alias("_shingle")).drop("_mark1", "_mark2")  # one of the lists of the same nodes
    lists = written(rare.join(sizes, F.col("shingle") == F.col("_shingle")).select("shingle", "node", "n", "root", "members"), "shingle-rare-lists")
    short = lists.filter(F.col("members") <= SHORT_LIST)
    a, b = (short.select(*[F.col(c).alias(f"{s}_{c}") for c in ("shingle", "node", "n", "root")]) for s in "ab")
    both = a.join(b, (F.col("a_shingle") == F.col("b_shingle")) & (F.col("a_node") < F.col("b_node")) & (F.col("a_root") != F.col("b_root")) & _similar_sizes())
    few = _links(both.select(F.col("a_node").alias("a"), F.col("b_node").alias("b")).distinct(), nodes, rows)
    parts = F.ceil(F.col("members") / HELD)
    own = F.pmod(F.xxhash64("node"), parts)
    cells = F.transform(F.sequence(F.lit(0).cast("long"), parts - 1), lambda x: F.struct(F.least(own, x).alias("i"), F.greatest(own, x).alias("j")))
    long = lists.filter(F.col("members") > SHORT_LIST).select("shingle", F.explode(cells).alias("cell"), "node", "root").select("shingle", "cell.i", "cell.j", "node", "root")
    common = counted.filter("f > 1").groupBy(F.col("node").alias("_node")).agg(F.first("n").alias("n"), F.collect_list("shingle").alias("common"))
    named = long.join(common, F.col("node") == F.col("_node")).drop("_node")
    keys = ["shingle", "i", "j"]
    many = map_arrow(named.repartition(*keys).sortWithinPartitions(*keys, "node"), _matched, "a long, b long")
    out = written(few.unionByName(many).distinct(), "shingle-rare-links")
    discard(open_, opened, counts, counted, rare, lists, few)
    return out


def _grown(new: DataFrame, roots: DataFrame | None) -> DataFrame:
    """Components with new links on top of the stars that the links before have become."""
    stars = new if roots is None else new.unionByName(roots.select(F.col("node").alias("a"), F.col("root").alias("b")))
    found = written(connected_components(stars), "shingle-roots")
    discard(new, *([] if roots is None else [roots]))
    return found


def _rooted(docs: DataFrame, text: str, doc_id: str) -> DataFrame:
    """(id, text_hash, root) of each document; text_hash is its node, root the smallest node of its component."""
    keys = row_keys(text, doc_id)
    body = F.coalesce(F.col(text).cast("string"), F.lit(""))
    rows = docs.select(keys["id"].alias("id"), keys["text_hash"].alias("node"), body.alias("text"))
    sets = written(map_arrow(rows, _signed, "id long, node long, n int, marks binary"), "shingle-marks")
    nodes = written(sets.dropDuplicates(["node"]).select("node", "n", "marks"), "shingle-own-marks")
    met = written(near_cells(nodes, LONGEST), "shingle-cells")
    roots = None
    for k in range(ROUNDS + 1):
        placed = _with_roots(met, roots)
        if placed is None:
            break
        pairs = _led(placed, F.col("node") if k == 0 else F.xxhash64("node", "band", F.lit(k)))
        roots = _grown(_links(pairs, nodes, rows), roots)
    placed = None if roots is None else _with_roots(met, roots)
    if placed is not None:
        roots = _grown(_by_rare_shingles(placed, nodes, rows), roots)
    last = written(met.select("node", F.col("node").alias("root")).limit(0), "shingle-roots") if roots is None else roots
    out = sets.select("id", "node").join(last.withColumnRenamed("node", "_node"), F.col("node") == F.col("_node"), "left").select("id", F.col("node").alias("text_hash"), F.coalesce("root", "node").alias("root"))
    out = written(out, "shingle-components")
    discard(met, nodes, sets, last)
    return out


def near_components(docs: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """One row for each document: doc_id, component_id (the smallest doc_id of its component)."""
    rows = _rooted(docs, text, doc_id)
    least = rows.groupBy(F.col("root").alias("_root")).agg(F.min("id").alias("component_id"))
    return rows.join(least, F.col("root") == F.col("_root")).select(F.col("id").alias("doc_id"), "component_id")


def near_deduplicated(docs: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """The documents with their own columns, one row of each component: that with the smallest doc_id, null last."""
    rows = _rooted(docs, text, doc_id)
    gone = losers(rows, "root")
    discard(rows)
    return without(docs, row_keys(text, doc_id), gone)
