"""SimHash near-dedup with a byte-position inverted index and count filtering.

Fingerprints of 64 bits that differ in 3 bits at most share at least 5 of their 8 positional bytes. Lists of single bytes
would hold a 256th of all fingerprints each, so the index is kept for choices of 4 positions: 70 lists for a fingerprint, a list
for each choice and value of its 4 bytes. The shared bytes of each pair that meets in a list are tallied over all 8 positions,
pairs that reach the guaranteed 5 are retained, and those are verified bit by bit. Pairs that share fewer than 4 bytes meet
nowhere. No pair leaves its task before it is verified; one that meets in several lists counts in the first.

A list of over PAIRWISE members is refined by a further byte, as retained pairs share a fifth; a refined list that is still long
holds members that differ in 24 bits only, at most 2^24 of them, and its pairs within 3 bits are found by the values one
flip around each member and two flips around each other, which is linear. A list of over LONGEST members is not held by one task:
it goes through a second shuffle, refined. All ways find the same links. Each list gives a spanning forest of its links,
and components are found by alternating stars.

Style: fingerprints and lists by mapInArrow with numpy, the rest DataFrames.

Defined cases. Null or empty text (no word): fingerprint zero, linked like any other. Fewer than 3 words: one shingle, the
whole sequence. A null doc_id takes part, but cannot be a component's id unless all its members' are null. Repeated rows
get the same component, and `near_deduplicated` keeps one row of each component, whatever ids repeat. An empty table gives an
empty table. Extra columns, whatever their names, are ignored by `near_components` and kept by `near_deduplicated`. A text is read
in blocks, so beyond its bytes a very long one needs little memory.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .components import connected_components
from .shared import discard, losers, map_arrow, row_keys, without, written

SHINGLE = 3
SEED = 42
MOST_BITS = 3
#: Bytes that two fingerprints within MOST_BITS are sure to share; positions of a list's key, the choices of so many, and their masks.
SHARED = 8 - MOST_BITS
KEYED = 4
CHOICES = list(combinations(range(8), KEYED))
MASKS = np.array([sum(0xFF << (8 * p) for p in c) for c in CHOICES], dtype=np.uint64)
#: Members of a list up to which all its pairs are compared, and up to which a task holds it; bytes of a text read at a time.
PAIRWISE, LONGEST = 1500, 1 << 20
BLOCK = 1 << 19
_BREAK = re.compile(rb"[\x20\x09-\x0D]")


def word_blocks(text: str | None, overlap: int) -> Iterator[list[bytes]]:
    """The words of a text with ASCII letters lowered, block by block; a block begins with the last `overlap` words before it."""
    raw, at, last = (text or "").encode("utf-8").lower(), 0, []
    while at < len(raw):
        end = _BREAK.search(raw, at + BLOCK)
        stop = end.start() if end else len(raw)
        words = last + raw[at:stop].split()
        yield words
        last, at = words[len(words) - overlap :] if len(words) > overlap else words, stop


def shingle_hashes(text: str | None, width: int, seed: int) -> Iterator[np.ndarray]:
    """Hashes of a text's shingles, block by block, repeats included; a text of fewer words has one shingle, all its words, and
    one without words has none."""
    import xxhash

    digest, found, short = xxhash.xxh64_intdigest, False, []
    for words in word_blocks(text, width - 1):
        if len(words) < width:
            short = words
            continue
        joined = b" ".join(words)
        ends = np.cumsum([len(w) + 1 for w in words]) - 1
        starts = np.concatenate(([0], ends[:-width] + 1)).tolist()
        found = True
        yield np.fromiter((digest(joined[a:b], seed) for a, b in zip(starts, ends[width - 1 :].tolist())), dtype=np.uint64, count=len(starts))
    if short and not found:
        yield np.array([digest(b" ".join(short), seed)], dtype=np.uint64)


def fingerprint(text: str | None) -> int:
    """The fingerprint of one text, unsigned."""
    counts, n = np.zeros(64, dtype=np.int64), 0
    for h in shingle_hashes(text, SHINGLE, SEED):
        n += len(h)
        counts += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits((2 * counts > n).astype(np.uint8), bitorder="little").view(np.uint64)[0])


def _fingerprints(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        found = np.fromiter((fingerprint(t.as_py()) for t in batch.column(2)), dtype=np.uint64, count=batch.num_rows)
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(found.view(np.int64))], names=["id", "text_hash", "fp"])


def fingerprints(docs: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """(id, text_hash, fp): fp is the fingerprint as a signed long."""
    rows = docs.select(*[c.alias(k) for k, c in row_keys(text, doc_id).items()], F.col(text).cast("string").alias("text"))
    return map_arrow(rows, _fingerprints, "id long, text_hash long, fp long")


def tally(diff: np.ndarray) -> np.ndarray:
    """Of differences between fingerprints: the number of positional bytes that are equal."""
    return (diff.reshape(-1, 1).view(np.uint8).reshape(-1, 8) == 0).sum(axis=1)


def _first_choice(diff: np.ndarray) -> np.ndarray:
    """The number of the first choice whose bytes are equal."""
    first = np.full(len(diff), len(CHOICES), dtype=np.int64)
    for k in range(len(CHOICES) - 1, -1, -1):
        first[(diff & MASKS[k]) == 0] = k
    return first


def _retained(a: np.ndarray, b: np.ndarray, choice: np.ndarray | int) -> np.ndarray:
    """Which pairs of a list (or of lists) reach the count, stand the verification and belong to that list."""
    diff = a ^ b
    at = np.nonzero(tally(diff) >= SHARED)[0]
    at = at[np.bitwise_count(diff[at]) <= MOST_BITS]
    own = choice if isinstance(choice, int) else choice[at]
    return at[_first_choice(diff[at]) == own]


def _forest(n: int, a: np.ndarray, b: np.ndarray) -> list[tuple[int, int]]:
    """A spanning forest of the links between members."""
    root = list(range(n))

    def find(x: int) -> int:
        while root[x] != x:
            root[x] = x = root[root[x]]
        return x

    kept = []
    for x, y in zip(a.tolist(), b.tolist()):
        p, q = find(x), find(y)
        if p != q:
            root[max(p, q)] = min(p, q)
            kept.append((x, y))
    return kept


def links_of_list(members: np.ndarray, choice: int) -> np.ndarray:
    """Rows (x, y) of links within MOST_BITS between members, enough to span their components; those of a short list only where
    it is the pair's first. Members are distinct and sorted."""
    n = len(members)
    if n > PAIRWISE:
        return np.concatenate([refined_links(part, positions) for part, positions in refined(members, CHOICES[choice])])
    i, j = np.triu_indices(n, 1)
    at = _retained(members[i], members[j], choice)
    return members[np.array(_forest(n, i[at], j[at]), dtype=np.int64).reshape(-1, 2)]


def refined(members: np.ndarray, positions: tuple[int, ...]) -> Iterator[tuple[np.ndarray, tuple[int, ...]]]:
    """The lists of a list under each further position, and their positions."""
    for p in sorted({*range(8)} - {*positions}):
        value = (members >> np.uint64(8 * p)) & np.uint64(0xFF)
        order = np.argsort(value, kind="stable")
        for part in np.split(members[order], np.nonzero(np.diff(value[order]))[0] + 1):
            if len(part) > 1:
                yield part, (*positions, p)


def refined_links(members: np.ndarray, positions: tuple[int, ...]) -> np.ndarray:
    """The same for a list whose members share five bytes, so that every pair reaches the count."""
    n = len(members)
    if n > PAIRWISE:
        return _links_by_flips(members, positions)
    i, j = np.triu_indices(n, 1)
    near = np.bitwise_count(members[i] ^ members[j]) <= MOST_BITS
    return members[np.array(_forest(n, i[near], j[near]), dtype=np.int64).reshape(-1, 2)]


def links_of_short_lists(members: np.ndarray, choice: np.ndarray, group: np.ndarray, longest: int) -> np.ndarray:
    """Links of many lists of at most `longest` members at once; group: the number of each member's list, in ascending order."""
    found = [np.zeros((0, 2), dtype=np.uint64)]
    for lag in range(1, longest):
        at = np.nonzero(group[lag:] == group[:-lag])[0]
        if not len(at):
            break
        a, b = members[at], members[at + lag]
        kept = _retained(a, b, choice[at])
        found.append(np.stack((a[kept], b[kept]), axis=1))
    return np.concatenate(found)


def _links_by_flips(members: np.ndarray, positions: tuple[int, ...]) -> np.ndarray:
    """Links of a long list whose members share these five positions, in time linear in its members: x and y are within 3 bits if some value is at most one flip from x
    and at most two from y. A table over the 24 free bits ties each value to one member around it, and all others that come
    by are linked to that one, so the links found span the same components."""
    free = [p for p in range(8) if p not in positions]
    place = np.zeros(len(members), dtype=np.int64)
    for k, p in enumerate(free):
        place |= ((members >> np.uint64(8 * p)) & np.uint64(0xFF)).astype(np.int64) << (8 * k)
    one = [0, *(1 << b for b in range(8 * len(free)))]
    two = [*one, *(a | b for a, b in combinations(one[1:], 2))]
    table = np.full(1 << (8 * len(free)), -1, dtype=np.int32)
    root, own, kept = np.arange(len(members)), np.arange(len(members), dtype=np.int32), []

    def tie(at: np.ndarray) -> None:
        nonlocal root
        other = table[at]
        hit = np.nonzero(other >= 0)[0]
        while (root != root[root]).any():
            root = root[root]
        hit = hit[root[other[hit]] != root[hit]]
        for x, y in zip(other[hit].tolist(), hit.tolist()):
            p, q = x, y
            while root[p] != p:
                p = root[p]
            while root[q] != q:
                q = root[q]
            if p != q:
                root[max(p, q)] = min(p, q)
                kept.append((x, y))

    for flip in one:
        at = place ^ flip
        tie(at)
        new = table[at] < 0
        table[at[new]] = own[new]
    for flip in two:
        tie(place ^ flip)
    return members[np.array(kept, dtype=np.int64).reshape(-1, 2)]


#: Lists of up to so many members are handled together.
SHORT = 12


def _lists(most: int, refine: bool):
    """Sorted rows (choice, key, fp) in; rows (a, b, over) out: links, with over null, and the members of lists over `most`, with
    the list's choice as over and the member as a. A list may go over batches; it is held until its key ends."""

    def batch_of(parts: list[np.ndarray], over: np.ndarray | None = None) -> pa.RecordBatch:
        both = np.concatenate([np.zeros((0, 2), dtype=np.uint64), *parts])
        over = pa.nulls(len(both), pa.int32()) if over is None else pa.array(over, pa.int32())
        return pa.RecordBatch.from_arrays([*(pa.array(np.ascontiguousarray(both[:, k]).view(np.int64)) for k in (0, 1)), over], names=["a", "b", "over"])

    def links(members: np.ndarray, choice: int) -> np.ndarray:
        if len(members) < 2:
            return np.zeros((0, 2), dtype=np.uint64)
        return refined_links(members, FIVES[choice]) if refine else links_of_list(members, choice)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []
        now: tuple[int, int] | None = None
        n = 0  # members of the list so far; over `most` they have been handed on
        for batch in batches:
            if not batch.num_rows:
                continue
            choice, key, fp = (batch.column(k).to_numpy(zero_copy_only=False) for k in range(3))
            fp = fp.view(np.uint64)
            begin = np.concatenate(([0], np.nonzero((choice[1:] != choice[:-1]) | (key[1:] != key[:-1]))[0] + 1))
            size = np.diff(np.append(begin, len(fp)))
            out: list[np.ndarray] = []
            if now != (int(choice[0]), int(key[0])):
                if held:
                    out.append(links(np.concatenate(held), now[0]))
                now, held, n = (int(choice[0]), int(key[0])), [], 0
            held.append(fp[: size[0]].copy())
            n += int(size[0])
            if n > most:
                members = np.concatenate(held)
                yield batch_of([np.stack((members, members), axis=1)], np.full(len(members), now[0]))
                held = []
            if len(begin) > 1:
                if held:
                    out.append(links(np.concatenate(held), now[0]))
                inner = np.arange(1, len(begin) - 1)
                for r in inner[size[inner] > (1 if refine else SHORT)].tolist():
                    out.append(links(fp[begin[r] : begin[r] + size[r]], int(choice[begin[r]])))
                few = inner[(size[inner] > 1) & (size[inner] <= SHORT)]
                if len(few) and not refine:
                    at = np.concatenate([np.arange(begin[r], begin[r] + size[r]) for r in few])
                    out.append(links_of_short_lists(fp[at], choice[at], np.repeat(few, size[few]), SHORT))
                now, held, n = (int(choice[-1]), int(key[-1])), [fp[begin[-1] :].copy()], int(size[-1])
            yield batch_of(out)
        if held:
            yield batch_of([links(np.concatenate(held), now[0])])

    return run


#: Choices of five positions, for lists that are refined in a shuffle of their own.
FIVES = list(combinations(range(8), KEYED + 1))


def near_links(fps: DataFrame, longest: int = LONGEST) -> DataFrame:
    """(a, b): links between distinct fingerprints (column fp, signed) that differ in MOST_BITS bits or fewer, enough of them to
    span all components."""
    signed = lambda masks: F.array(*[F.lit(int(m)) for m in np.array(masks, dtype=np.uint64).view(np.int64)])
    dealt = lambda rows: rows.repartition("choice", "key").sortWithinPartitions("choice", "key", "fp")
    rows = fps.select("fp", F.posexplode(signed(MASKS)).alias("choice", "mask"))
    rows = rows.select(F.col("choice").cast("int").alias("choice"), F.col("fp").bitwiseAND(F.col("mask")).alias("key"), "fp")
    schema = "a long, b long, over int"
    first = written(map_arrow(dealt(rows), _lists(longest, False), schema), "fingerprint-lists")
    links, over = first.filter("over IS NULL").select("a", "b"), first.filter("over IS NOT NULL")
    if over.isEmpty():
        return links
    fives = {f: k for k, f in enumerate(FIVES)}
    finer = F.array(*[F.array(*[F.struct(F.lit(fives[tuple(sorted((*c, p)))]).alias("choice"), F.lit(int(np.array([sum(0xFF << (8 * x) for x in (*c, p))], dtype=np.uint64).view(np.int64)[0])).alias("mask")) for p in range(8) if p not in c]) for c in CHOICES])
    again = over.select(F.col("a").alias("fp"), F.explode(F.get(finer, F.col("over"))).alias("x")).select(F.col("x.choice").alias("choice"), F.col("fp").bitwiseAND(F.col("x.mask")).alias("key"), "fp").distinct()
    return links.unionByName(map_arrow(dealt(again), _lists(1 << 24, True), schema).select("a", "b"))


def _rooted(docs: DataFrame, text: str, doc_id: str) -> DataFrame:
    """(id, text_hash, fp, root) of each document; root: the smallest fingerprint of the component."""
    rows = written(fingerprints(docs, text, doc_id), "fingerprints")
    links = near_links(rows.select("fp").distinct())
    roots = written(connected_components(links), "fingerprint-roots")
    return rows.join(roots, F.col("fp") == F.col("node"), "left").select("id", "text_hash", "fp", F.coalesce("root", "fp").alias("root"))


def near_components(docs: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """One row for each document: doc_id, fingerprint (16 hex digits), component_id."""
    rows = written(_rooted(docs, text, doc_id), "fingerprint-rows")
    ids = written(rows.groupBy(F.col("root").alias("_root")).agg(F.min("id").alias("component_id")), "fingerprint-components")
    out = rows.join(ids, F.col("root") == F.col("_root"))
    return out.select(F.col("id").alias("doc_id"), F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def near_deduplicated(docs: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """The documents with their own columns, one row of each component: that with the smallest doc_id, null last."""
    rows = written(_rooted(docs, text, doc_id).select("id", "text_hash", "root"), "fingerprint-rows")
    gone = losers(rows, "root")
    discard(rows)
    return without(docs, row_keys(text, doc_id), gone)
