"""Byte-level BPE of many short words at a time, in numpy.

Words lie in a matrix, a byte in a cell, with links between the cells of a match of the tokenizer's pattern. Each step looks up, for every
word that still has a pair, the leftmost pair of lowest rank, contracts it and ranks the two pairs that this makes anew, so a
word costs as many steps as it has contractions. The rule is the library's, pair by pair of its list of merges."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Words whose matches follow from classes of bytes: letters (such as any Unicode version has), digits, and ASCII marks but for the
#: apostrophe, with single line ends inside. A match is the space and a run of one class, a run, or a line end.
_SOLID = r"[A-Za-z0-9\x{C0}-\x{D6}\x{D8}-\x{F6}\x{F8}-\x{17F}!-&(-/:-@\[-`{-~]+"
SIMPLE = rf"^{_SOLID}(\n{_SOLID})*$"
_BYTES = np.arange(256)
LINE_END = 3
CLASS = np.select([_BYTES == 10, (_BYTES >= 48) & (_BYTES < 58), (_BYTES >= 128) | (_BYTES >= 65) & (_BYTES < 91) | (_BYTES >= 97) & (_BYTES < 123)], [LINE_END, 1, 0], 2).astype(np.int8)
#: Bytes of a word, its space included, by which matrices are made; words that are handled at a time.
WIDTHS, WORDS = (6, 8, 10, 12, 16, 24, 32), 20_000
NONE = np.iinfo(np.int32).max
_ODD = np.uint64(0x9E3779B97F4A7C15)


def shown_bytes() -> list[str]:
    """How byte-level vocabularies write each byte: printable ones of Latin-1 as they are, the others as characters from 256 on."""
    plain = {*range(33, 127), *range(161, 173), *range(174, 256)}
    others = iter(range(256, 512))
    return [chr(b) if b in plain else chr(next(others)) for b in range(256)]


class ShortWords:
    def __init__(self, vocab: dict[str, int], merges: list[tuple[str, str]]) -> None:
        self.size = np.int64(max(vocab.values()) + 1)
        self.of_byte = np.array([vocab[c] for c in shown_bytes()], dtype=np.int64)
        self.made = np.array([vocab[a + z] for a, z in merges], dtype=np.int64)
        keys = np.array([vocab[a] * int(self.size) + vocab[z] for a, z in merges], dtype=np.int64)
        self.shift = np.uint64(64 - max(4, (4 * len(keys)).bit_length()))
        self.keys = np.full(1 << (64 - int(self.shift)), -1, dtype=np.int64)
        self.ranks = np.full(len(self.keys), NONE, dtype=np.int32)
        at, todo = self._slot(keys), np.arange(len(keys))
        while len(todo):  # those that find their slot empty take it, the first of each slot
            free = np.nonzero(self.keys[at[todo]] < 0)[0]
            first = free[np.unique(at[todo[free]], return_index=True)[1]]
            self.keys[at[todo[first]]], self.ranks[at[todo[first]]] = keys[todo[first]], todo[first]
            todo = np.delete(todo, first)
            at[todo] = (at[todo] + 1) % len(self.keys)
        self.of_bytes = self.rank(np.repeat(self.of_byte, 256), np.tile(self.of_byte, 256)).reshape(256, 256)

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        return ((keys.astype(np.uint64) * _ODD) >> self.shift).astype(np.int64)

    def rank(self, a: np.ndarray, z: np.ndarray) -> np.ndarray:
        """The ranks of pairs of ids; NONE where a pair is not merged."""
        keys = a * self.size + z
        at = self._slot(keys)
        held = self.keys[at]
        out = np.where(held == keys, self.ranks[at], NONE).astype(np.int32)
        todo = np.nonzero((held != keys) & (held >= 0))[0]
        while len(todo):
            at[todo] = (at[todo] + 1) % len(self.keys)
            held = self.keys[at[todo]]
            same = held == keys[todo]
            out[todo[same]] = self.ranks[at[todo[same]]]
            todo = todo[~same & (held >= 0)]
        return out

    def simple(self, bodies: pa.StringArray) -> np.ndarray:
        """Which words `ids_of` can take."""
        short = pc.less(pc.binary_length(bodies), WIDTHS[-1])
        return pc.and_(short, pc.match_substring_regex(bodies, SIMPLE)).to_numpy(zero_copy_only=False)

    def ids_of(self, bodies: pa.StringArray, kind: str) -> pa.ListArray:
        """Ids of simple words, each behind its space."""
        sizes = pc.binary_length(bodies).to_numpy().astype(np.int64) + 1
        raw = np.frombuffer(pc.binary_join(pa.ListArray.from_arrays(pa.array([0, len(bodies)], pa.int32()), bodies), " ")[0].as_buffer(), dtype=np.uint8)
        begins = np.cumsum(sizes) - sizes  # of the spaces, in " " + raw
        raw = np.concatenate((np.array([32], dtype=np.uint8), raw))
        order, ids, counts, least = [], [np.zeros(0, dtype=kind)], [], 0
        for width in WIDTHS:
            some = np.nonzero((sizes > least) & (sizes <= width))[0]
            least = width
            for k in range(0, len(some), WORDS):
                own = some[k : k + WORDS]
                tokens, n = self._contracted(raw, begins[own], sizes[own], width)
                order.append(own)
                ids.append(tokens.astype(kind))
                counts.append(n)
        offsets = np.concatenate(([0], np.cumsum(np.concatenate([np.zeros(0, dtype=np.int64), *counts])))).astype(np.int32)
        back = np.empty(len(bodies), dtype=np.int64)
        back[np.concatenate([np.zeros(0, dtype=np.int64), *order])] = np.arange(len(bodies))
        return pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate(ids))).take(pa.array(back))

    def _contracted(self, raw: np.ndarray, begins: np.ndarray, sizes: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
        """The ids of some words, one after the other, and how many each has. A cell's links go to `width` where nothing follows
        and to -1 where nothing stands before; an id of -1 is none."""
        n, wide = len(begins), width + 1
        place = np.arange(wide)
        inside = place < sizes[:, None]
        cells = raw[np.minimum(begins[:, None] + place, len(raw) - 1)]
        tok = np.where(inside, self.of_byte[cells], -1)
        kind = CLASS[cells]
        tied = inside[:, 1:] & (kind[:, :-1] == kind[:, 1:]) & (kind[:, 1:] != LINE_END)  # to the next cell
        tied[:, 0] = True  # the space
        rank = np.full((n, wide), NONE, dtype=np.int32)
        rank[:, :-1] = np.where(tied, self.of_bytes[cells[:, :-1], cells[:, 1:]], NONE)
        after, before = np.full((n, wide), width), np.full((n, wide), -1)
        after[:, :-1] = np.where(tied, place[1:], width)
        before[:, 1:] = np.where(tied, place[:-1], -1)
        flat, ranks, after, before = tok.reshape(-1), rank.reshape(-1), after.reshape(-1), before.reshape(-1)
        row = np.arange(n)
        while len(row):
            own = rank if len(row) == n else rank[row]
            p = own.argmin(axis=1)
            r = own[np.arange(len(row)), p]
            live = r < NONE
            row, r = row[live], r[live]
            base = row * wide
            p = base + p[live]
            q = base + after[p]
            s = after[q]
            flat[p], flat[q], ranks[q] = self.made[r], -1, NONE
            after[p] = s
            more = s < width
            at = base + s
            before[at[more]] = (p - base)[more]
            fresh = np.full(len(row), NONE, dtype=np.int32)
            fresh[more] = self.rank(flat[p[more]], flat[at[more]])
            ranks[p] = fresh
            o = before[p]
            more = o >= 0
            at = (base + o)[more]
            ranks[at] = self.rank(flat[at], flat[p[more]])
        kept = tok >= 0
        return tok[kept], kept.sum(axis=1)
