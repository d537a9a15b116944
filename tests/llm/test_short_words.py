"""Short words by numpy against the library, word by word."""

from __future__ import annotations

import random

import numpy as np
import pyarrow as pa

from tastegrid.llm import token_store

ALPHABET = "etaoinshrdlu" * 4 + "ETAéüßñœſ0123456789.,;:!?()-_*/<|>\"#@`{}~^\n"


def words(n):
    draw = random.Random(7)
    found = {"".join(draw.choice(ALPHABET) for _ in range(draw.randint(1, 34))) for _ in range(n)}
    return sorted(found | {"the", "The.", "information", "aaaaaaaaaaaaaaaaaaaaaaaaaaaaaaa", "1st", "a\nb", "été", "ohne'n", "don't", "日本", "a\n\nb", "x²", "é" * 15, "é" * 16})


def test_short_words_equal_the_library():
    tool = token_store.Encoder(token_store.public_file())
    bodies = pa.array(words(20_000))
    simple = tool.words.simple(bodies)
    assert 0.3 < simple.mean() < 1
    kept = [w for w, s in zip(bodies.to_pylist(), simple) if s]
    assert not {"ohne'n", "don't", "日本", "a\n\nb", "x²", "é" * 16} & set(kept) and {"a\nb", "é" * 15} <= set(kept)
    want = [e.ids for e in tool.tool.encode_batch([" " + w for w in kept], add_special_tokens=False)]
    assert tool.words.ids_of(bodies.filter(pa.array(simple)), tool.kind).to_pylist() == want
    for few in ([], ["the"]):
        assert len(tool.words.ids_of(pa.array(few, pa.string()), tool.kind)) == len(few)


def test_short_words_do_not_reach_the_library():
    """op10_token_store: most of its time was the library's, over words met for the first time."""
    tool = token_store.Encoder(token_store.public_file())
    text = " ".join(words(2000)).replace("\n", "").replace("'", "")
    text = " ".join(w for w in text.split() if len(w) < 12)
    want, seen, whole = tool.tool.encode(text, add_special_tokens=False).ids, [], tool._whole
    tool._whole = lambda texts: (seen.extend(texts), whole(texts))[1]
    (ids,) = tool.encode(pa.array([text]))
    assert ids[:-1].tolist() == want and ids[-1] == token_store.END
    assert sum(map(len, seen)) < 0.2 * len(text)


def test_a_vocabulary_of_another_kind_goes_to_the_library():
    tool = token_store.Encoder(token_store.public_file())
    tool.words = None
    (ids,) = tool.encode(pa.array(["the cat sat."]))
    assert np.array_equal(ids[:-1], tool.tool.encode("the cat sat.", add_special_tokens=False).ids)
