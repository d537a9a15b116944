"""The pipeline's near-dedup against brute force over whole sets of five-word shingles."""

from __future__ import annotations

import corpus_pipeline
import pytest
from tastegrid.llm import shingle_dedup

DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint"


def shingles(text):
    words = (text or "").encode().lower().split()
    return {b" ".join(words[i : i + 5]) for i in range(max(1, len(words) - 4))}


def brute_force(rows):
    """The smallest doc_id of each document's component."""
    root = {i: i for i, _ in rows}
    sets = {i: shingles(t) for i, t in rows}
    for i in root:
        for j in root:
            shared = len(sets[i] & sets[j])
            if i < j and 5 * shared >= 4 * (len(sets[i]) + len(sets[j]) - shared):
                a, b = root[i], root[j]
                root = {k: min(a, b) if r in (a, b) else r for k, r in root.items()}
    return root


def test_edited_copies_go(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = [(r["doc_id"], r["text"]) for r in docs.select("doc_id", "text").collect()]
    want = brute_force(rows)
    got = {r["doc_id"]: r["component_id"] for r in shingle_dedup.near_components(docs).collect()}
    assert got == want
    stay = corpus_pipeline.near_stage(spark, docs, sf)
    assert stay.columns == docs.columns and sorted(r["doc_id"] for r in stay.collect()) == sorted(set(want.values()))
    assert {145, 177}.isdisjoint(set(want.values()))


def test_chains_short_and_missing_texts(spark):
    words = [f"w{i}" for i in range(200)]
    chain = [" ".join(words[k : k + 120]) for k in range(0, 60, 6)]  # neighbours are near, the ends are not
    texts = [*chain, None, "", " \n", "one two", "One  two", "one", " ".join(words[100:]), " ".join(words[100:]).upper()]
    docs = spark.createDataFrame([(i, t, None, None, 0) for i, t in enumerate(texts)], DOCS)
    got = {r["doc_id"]: r["component_id"] for r in shingle_dedup.near_components(docs).collect()}
    assert got == brute_force(list(enumerate(texts))) and got[len(chain) - 1] == 0
    none = docs.filter("doc_id < 2").unionByName(spark.createDataFrame([(None, chain[0], None, None, 0)], DOCS))
    assert [r["doc_id"] for r in shingle_dedup.near_deduplicated(none).collect()] == [0]  # a null id ranks last
    assert shingle_dedup.near_deduplicated(docs.limit(0)).isEmpty()


def family(rng, n, words=120, edits=6, passage=0):
    """Copies of one text with some words changed, so that their similarities lie on both sides of the limit."""
    base, out = [f"b{i}" for i in range(words)], []
    for k in range(n):
        own = list(base)
        for at in rng.choice(range(passage, words), edits, replace=False):
            own[at] = f"e{k}x{at}"
        out.append(" ".join(own))
    return out


@pytest.mark.parametrize(("rounds", "short", "held"), [(0, 16, 1500), (0, 1, 1500), (0, 1, 20), (1, 4, 30), (-1, 3, 1500)])
def test_every_way_finds_the_same_components(spark, monkeypatch, rounds, short, held):
    import numpy as np

    rng = np.random.default_rng(2)
    texts = family(rng, 50) + family(rng, 40, edits=2, passage=70) + family(rng, 60, words=90, edits=40, passage=40)
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string").repartition(3)
    for name, value in (("ROUNDS", max(rounds, 0)), ("SHORT_LIST", short), ("HELD", held)):
        monkeypatch.setattr(shingle_dedup, name, value)
    if rounds < 0:  # nothing is compared before the rarest shingles
        monkeypatch.setattr(shingle_dedup, "_led", lambda placed, order: placed.select(placed["node"].alias("a"), placed["node"].alias("b")).limit(0))
    got = {r["doc_id"]: r["component_id"] for r in shingle_dedup.near_components(docs).collect()}
    assert got == brute_force(list(enumerate(texts))) and 40 < len(set(got.values())) < 150


def test_pairs_by_matrix_product(monkeypatch):
    import numpy as np

    rng = np.random.default_rng(6)
    sets = [shingle_dedup.shingles(t) for t in family(rng, 60, edits=4)]
    roots = rng.integers(0, 20, len(sets))
    for columns in (7, 4096):
        monkeypatch.setattr(shingle_dedup, "COLUMNS", columns)
        links = shingle_dedup.similar_pairs(sets, np.array([len(x) for x in sets]), roots)
        for i, j in links:
            shared = len(np.intersect1d(sets[i], sets[j]))
            assert roots[i] != roots[j] and 5 * shared >= 4 * (len(sets[i]) + len(sets[j]) - shared)


def test_the_count_of_shared_bytes_tells_near_from_far():
    import numpy as np

    def marks(words):
        least = shingle_dedup.least_values(shingle_dedup.shingles(" ".join(words)))
        return np.frombuffer(shingle_dedup.positional_bytes(least), dtype=np.uint8)

    rng = np.random.default_rng(1)
    near, far = 0, 0
    for k in range(60):
        words = [f"w{k}x{i}" for i in range(904)]
        a = marks(words)
        b = marks([*words[:-100], *(f"n{k}x{i}" for i in range(100))])  # 800 of 1,000 shingles shared
        c = marks([*words[: int(rng.integers(100, 500))], *(f"m{k}x{i}" for i in range(500))])
        near += int((a == b).sum() >= shingle_dedup.LEAST_SHARED)
        far += int((a == c).sum() >= shingle_dedup.LEAST_SHARED)
    assert near == 60 and far == 0


def exact_pair(rng, n):
    """Two sets of n shingles, n divisible by 9, with a similarity of exactly 0.8."""
    import numpy as np

    hashes = rng.integers(0, 1 << 64, 10 * n // 9, dtype=np.uint64)
    return hashes[:n], hashes[len(hashes) - n :]


def test_fingerprints_of_the_stage_are_simhashes():
    """At 0.8 the angle between two sets is 27.3 degrees, so 0.1515 of all bits differ."""
    import numpy as np

    rng = np.random.default_rng(3)
    differ = []
    for n in (9, 90, 900, 9000):
        marks = (np.frombuffer(shingle_dedup.positional_bytes(shingle_dedup.least_values(x)), dtype=np.uint8) for k in range(20) for x in exact_pair(rng, n))
        differ.append(np.mean([np.unpackbits(a ^ b).mean() for a, b in zip(*[marks] * 2)]))
    assert max(abs(x - 0.1515) for x in differ) < 0.012


def test_pairs_at_the_limit_meet_in_the_index_and_reach_the_count():
    import numpy as np

    rng = np.random.default_rng(4)
    vectors = np.array([shingle_dedup.folded(x) for k in range(300) for x in exact_pair(rng, 9 * int(rng.integers(1, 90)))])
    marks = np.frombuffer(shingle_dedup.positional_bytes(vectors), dtype=np.uint8).reshape(-1, shingle_dedup.GROUPS, 8)
    met = set()
    for g in range(shingle_dedup.GROUPS):
        i, j = shingle_dedup.candidates(np.ascontiguousarray(marks[:, g]).view(np.uint64).ravel(), shingle_dedup.CHOICES)
        met |= set(zip(i.tolist(), j.tolist()))
    assert {(k, k + 1) for k in range(0, 600, 2)} <= {(min(x), max(x)) for x in met} and len(met) < 400
    assert ((marks[::2] == marks[1::2]).sum(axis=(1, 2)) >= shingle_dedup.LEAST_SHARED).all()


@pytest.mark.parametrize("longest", [40, 1])
def test_dealt_lists_find_the_same_components(spark, monkeypatch, longest):
    import numpy as np

    rng = np.random.default_rng(5)
    texts = family(rng, 40) + family(rng, 50, words=90, edits=1) + [" ".join(f"v{k}x{i}" for i in range(60)) for k in range(20)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string").repartition(3)
    monkeypatch.setattr(shingle_dedup, "LONGEST", longest)
    got = {r["doc_id"]: r["component_id"] for r in shingle_dedup.near_components(docs).collect()}
    assert got == brute_force(list(enumerate(texts))) and 60 < len(set(got.values())) < 110


def test_long_lists_lose_no_candidate(monkeypatch):
    import numpy as np

    rng = np.random.default_rng(7)
    fps = rng.integers(0, 1 << 64, 2000, dtype=np.uint64)
    fps[500:] = fps[0] ^ (rng.integers(0, 1 << 64, 1500, dtype=np.uint64) & rng.integers(0, 1 << 64, 1500, dtype=np.uint64) & rng.integers(0, 1 << 64, 1500, dtype=np.uint64))
    found = {}
    for most in (1, 64, 5000):
        monkeypatch.setattr(shingle_dedup, "PAIRWISE", most)
        found[most] = shingle_dedup.component_roots(len(fps), *shingle_dedup.candidates(fps, shingle_dedup.CHOICES))
    i, j = np.triu_indices(len(fps), 1)
    diff = fps[i] ^ fps[j]
    near = (np.bitwise_count(diff) <= shingle_dedup.NEAR_BITS) & ((diff[:, None].view(np.uint8) == 0).sum(axis=1) >= shingle_dedup.KEYED)
    assert near.sum() > 1000 and all((root[i[near]] == root[j[near]]).all() for root in found.values())
    assert (found[5000] == shingle_dedup.component_roots(len(fps), i[near], j[near])).all()
