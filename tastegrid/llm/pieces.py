"""Cutting batches of texts at single spaces for byte-level BPE, in Arrow, so that a batch's distinct pieces are encoded once.

In a text whose single spaces stand between characters that are not white space, the pattern of the tokenizers always starts
a new match at such a space, so the pieces between them (each with its leading space) can be encoded apart, in any order and
side by side. Texts with any other space are not cut. What a batch holds is bounded by its bytes; between batches some pieces
are kept with their ids, bounded in number and length."""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator, Sequence
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: White space of any Unicode version that a library may carry, as a class of Arrow's regular expressions.
BLANK = r"[\s\p{Z}\x0B\x1C-\x1F\x{85}]"
#: Bytes of texts handled at a time; a longer text is handled alone.
BATCH_BYTES = 8_000_000


@dataclass(frozen=True)
class Cut:
    """bodies: distinct pieces that follow a space. heads: of each text what stands before its first space. index: of each
    place its piece, heads counted behind bodies. offsets: where the places of each text begin. whole: numbers of the texts
    that must not be cut."""

    bodies: pa.StringArray
    heads: pa.StringArray
    index: np.ndarray
    offsets: np.ndarray
    whole: np.ndarray


def cut(texts: pa.Array, solid: Sequence[str] = ()) -> Cut:
    """Cuts texts (null: empty); those that hold a string of solid stay whole."""
    texts = texts.fill_null("") if texts.null_count else texts
    split = pc.split_pattern(texts, " ")
    coded = split.flatten().dictionary_encode()
    offsets = split.offsets.to_numpy().astype(np.int64)
    offsets = offsets - offsets[0]
    index, bodies, n = coded.indices.to_numpy().astype(np.int64), coded.dictionary, len(texts)
    flag = lambda pattern: pc.match_substring_regex(bodies, pattern).to_numpy(zero_copy_only=False)
    opens, closes = flag(f"^({BLANK}|$)"), flag(f"{BLANK}$")
    first = np.zeros(len(index), dtype=bool)
    first[offsets[:-1]] = True
    bad = opens[index] & ~first | closes[index]
    whole = np.add.reduceat(bad, offsets[:-1]) > 0 if n else np.zeros(0, dtype=bool)
    for x in solid:
        whole |= pc.match_substring(texts, x).to_numpy(zero_copy_only=False)
    heads = bodies.take(pa.array(index[offsets[:-1]]))
    index[offsets[:-1]] = len(bodies) + np.arange(n)
    plain = ~(opens | closes)
    for x in solid:
        plain &= ~pc.match_substring(bodies, x).to_numpy(zero_copy_only=False)
    number = np.cumsum(plain) - 1  # bodies of whole texts only go; nothing refers to them but those texts
    inside = index < len(bodies)
    index[inside] = np.where(plain[index[inside]], number[index[inside]], 0)
    index[~inside] -= len(bodies) - int(plain.sum())
    return Cut(bodies.filter(pa.array(plain)), heads, index, offsets, np.nonzero(whole)[0])


def lines_of(bodies: pa.StringArray, at_a_time: int = 4000) -> list[str]:
    """Bodies side by side, each behind its space, so many in a line."""
    ends = np.append(np.arange(0, len(bodies), at_a_time), len(bodies)).astype(np.int32)
    joined = pc.binary_join(pa.ListArray.from_arrays(pa.array(ends), bodies), " ")
    return [" " + x for x in joined.to_pylist()]


def put_together(lists: pa.ListArray, made: Cut, instead: dict[int, np.ndarray]) -> list[np.ndarray]:
    """The ids of each text, from the ids of each piece; those of whole texts come from instead."""
    if not len(made.heads):
        return []
    taken = lists.take(pa.array(made.index))
    ids, at = taken.flatten().to_numpy(), taken.offsets.to_numpy()
    at = (at - at[0])[made.offsets]
    return [instead[k] if k in instead else ids[a:b] for k, (a, b) in enumerate(zip(at[:-1].tolist(), at[1:].tolist()))]


def slices(batch: pa.RecordBatch, column: int, most: int = BATCH_BYTES) -> Iterator[pa.RecordBatch]:
    """A batch in parts whose texts have at most so many bytes, or a single text."""
    size = np.cumsum(pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False).astype(np.int64))
    at = 0
    while at < batch.num_rows:
        end = max(at + 1, int(np.searchsorted(size, (size[at - 1] if at else 0) + most, "right")))
        yield batch.slice(at, end - at)
        at = end


def gathered(batches: Iterable[pa.RecordBatch], column: int, most: int = BATCH_BYTES) -> Iterator[pa.RecordBatch]:
    """The rows of some batches in order, put together and cut so that texts have at most so many bytes, or a single text. What
    arrives is small, so that little stands outside the heap on either side; what is encoded at a time is large."""
    held, size = [], 0

    def joined() -> pa.RecordBatch:
        return held[0] if len(held) == 1 else pa.Table.from_batches(held).combine_chunks().to_batches()[0]

    for batch in batches:
        for part in slices(batch, column, most):
            own = pc.sum(pc.binary_length(part.column(column))).as_py() or 0
            if held and size + own > most:
                yield joined()
                held, size = [], 0
            held.append(part)
            size += own
    if held:
        yield joined()


class Known:
    """Ids of the keys met last, as Arrow arrays: at most so many keys, of at most `longest` bytes each."""

    def __init__(self, most: int = 150_000, longest: int = 32) -> None:
        self.most, self.longest = most, longest
        self.keys: pa.Array | None = None
        self.lists: pa.ListArray | None = None

    def ids_of(self, keys: pa.Array, make: Callable[[pa.Array], pa.ListArray]) -> pa.ListArray:
        """The lists of some distinct keys; make gets those that are not known."""
        if self.keys is None:
            out = make(keys)
        else:
            place = pc.index_in(keys, value_set=self.keys)
            new = place.is_null().to_numpy(zero_copy_only=False)
            at = place.fill_null(0).to_numpy().astype(np.int64)
            at[new] = len(self.keys) + np.arange(new.sum())
            made = make(keys.filter(pa.array(new)))
            out = pa.concat_arrays([self.lists, made]).take(pa.array(at))
        short = pc.less_equal(pc.binary_length(keys), self.longest)
        now, lists = [keys.filter(short)], [out.filter(short)]
        if self.keys is not None:
            gone = pc.invert(pc.is_in(self.keys, value_set=now[0]))
            now.append(self.keys.filter(gone))
            lists.append(self.lists.filter(gone))
        first = pa.array(np.arange(min(self.most, sum(map(len, now)))))
        self.keys, self.lists = pa.concat_arrays(now).take(first), pa.concat_arrays(lists).take(first)
        return out


class Cache:
    """What keys map to, in two generations: when the young one is full the old one goes, so frequent keys stay. Keys over
    `longest` characters are forgotten at the next call, so the bytes held are bounded too."""

    def __init__(self, size: int, longest: int = 64) -> None:
        self.size, self.longest, self.young, self.old, self.once = size, longest, {}, {}, []

    def fill(self, keys: set[str], make: Callable[[list[str]], Iterable[object]]) -> dict[str, object]:
        """A mapping that has all these keys, good until the next call; make gets those that are not known."""
        for k in self.once:
            del self.young[k]
        self.once = []
        if len(self.young) > self.size:
            self.old, self.young = self.young, {}
        young, old = self.young, self.old
        missing = keys.difference(young)
        if old:
            for k in [k for k in missing if k in old]:
                young[k] = old[k]
                missing.discard(k)
        if missing:
            new = list(missing)
            young.update(zip(new, make(new), strict=True))
            self.once = [k for k in new if len(k) > self.longest]
        return young
