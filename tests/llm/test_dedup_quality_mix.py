"""Exact dedup, line rules, mixing and SimHash, against DuckDB or brute force on small tables with the awkward cases."""

from __future__ import annotations

import hashlib
import random
import re
from collections import Counter, defaultdict

import pytest
import xxhash
from pyspark.sql import functions as F

from helpers import assert_same, duck
from tastegrid.llm import exact_dedup, line_quality, mixing, queries, simhash
from tastegrid.llm.components import connected_components

DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint"
LONG = " ".join(f"w{i % 977}" for i in range(60_000))
WS = re.compile(r"[\x20\x09-\x0D]+")


def docs_of(spark, texts, sources=None):
    rows = [(i, t, None if i % 3 else "en", (sources or [None, "a", "b"])[i % 3], None if i % 2 else len(t or "")) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, DOCS)


@pytest.fixture(scope="module")
def awkward(spark):
    rng = random.Random(3)
    words = ["one", "Two", "three.", "four", "x", "é", "🙂"]
    texts = [None, "", " \t\n", "a b", "ab", "a\tb\n", LONG, LONG + " ", "word"] + [" ".join(rng.choice(words) for _ in range(rng.randrange(90))) for _ in range(40)]
    docs = docs_of(spark, texts)
    again = spark.createDataFrame([(3, "a b", None, None, 3), (3, "a b", None, None, 3), (None, "ab", None, "b", 2), (None, None, None, None, None)], DOCS)
    return docs.unionByName(again).coalesce(2).persist()


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DOCS)


@pytest.mark.parametrize("name", sorted(queries.oracle_sql()))
def test_matches_duckdb(spark, sf, name):
    assert_same(queries.queries()[name](spark, sf).toPandas(), duck(queries.oracle_sql()[name], sf))


def test_exact_dedup_by_brute_force(awkward):
    rows = awkward.collect()
    groups = defaultdict(list)
    for r in rows:
        groups[WS.sub("", r["text"] or "")].append(r)
    got = exact_dedup.exact_dedup(awkward).collect()
    assert len(got) == len(rows)
    want = {}
    for text, own in groups.items():
        best = min(own, key=lambda r: (-len(r["text"] or ""), r["doc_id"] is None, r["doc_id"] or 0))
        want[hashlib.sha256(text.encode()).hexdigest()] = (best["doc_id"], len(own))
    assert {(r["text_sha256"], r["keep_id"], r["group_size"]) for r in got} == {(h, *x) for h, x in want.items()}
    assert Counter(r["text_sha256"] for r in got if r["kept"]) == Counter(want.keys())
    kept = exact_dedup.deduplicated(awkward)
    assert kept.columns == awkward.columns and kept.count() == len(want)


def test_exact_dedup_filter_has_no_false_negative(spark):
    docs = docs_of(spark, [f"t{i % 300}" for i in range(500)])
    got = exact_dedup.exact_dedup(docs)
    assert got.filter("kept").count() == 300 and got.filter("group_size = 2").count() == 400


def test_empty_tables(empty):
    assert exact_dedup.exact_dedup(empty).isEmpty() and exact_dedup.deduplicated(empty).isEmpty()
    assert line_quality.line_quality(empty).isEmpty() and mixing.mix(empty).isEmpty() and mixing.mixed(empty).isEmpty()
    assert simhash.near_components(empty).isEmpty() and simhash.near_deduplicated(empty).isEmpty()


def counts(text):
    words = [w for w in WS.split(text or "") if w]
    windows = Counter(tuple(words[i : i + 3]) for i in range(len(words) - 2))
    covered = {i + k for i in range(len(words) - 2) if windows[tuple(words[i : i + 3])] > 1 for k in range(3)}
    lines = [x for x in (text or "").split("\n") if WS.sub("", x)]
    return len(words), sum(map(len, words)), sum(c in line_quality.SYMBOLS for c in text or ""), len(lines) - len(set(lines)), len(covered)


def test_line_quality_counts_by_brute_force(awkward):
    extra = docs = awkward.withColumn("kept", F.lit("clash")).withColumn("n_words", F.lit(-1))
    got = line_quality.line_quality(extra).collect()
    assert len(got) == docs.count()
    for r in got:
        n = counts(r["text"])
        assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) == n
        failed = n[0] < 50 or 100 * n[4] > 50 * n[0]
        assert r["base_failed"] == failed and not (failed and r["kept"])


def test_line_rules(spark):
    prose = " ".join(f"Some{i} clean{i} prose" for i in range(30)) + "."
    menu = "Home | News | Sport | Weather | About us and many more words to make it long " * 8
    junk = " ".join(f"word{i}%%%" for i in range(90)) + "."
    got = {r["doc_id"]: r for r in line_quality.line_quality(docs_of(spark, [prose, prose + "\nLog in", menu, junk, prose + "\n" + menu * 3])).collect()}
    assert got[0]["kept"] and got[1]["kept"] and got[1]["cleaned_text"] == prose
    assert not got[2]["kept"] and not got[3]["kept"] and not got[4]["kept"]


def test_words_over_the_packing_limit_are_all_candidates(spark, monkeypatch):
    text = "a b c d a b c e f g"
    got = line_quality.line_quality(docs_of(spark, [text])).first()
    assert got["n_repeat_words"] == counts(text)[4] == 6


def targets(sizes):
    weights = {s: mixing.WEIGHTS[k % 3] for k, s in enumerate(sorted(sizes, key=lambda s: (s is None, s or "")))}
    total, out, open_ = sum(sizes.values()), {}, dict(weights)
    left = float(total)
    while open_:
        unit = left / sum(open_.values())
        over = {s for s, w in open_.items() if unit * w > 3 * sizes[s]}
        if not over:
            return out | {s: unit * w for s, w in open_.items()}
        for s in over:
            out[s] = 3.0 * sizes[s]
            left -= out[s]
            open_.pop(s)
    return out


def test_mix_targets_and_totals(spark):
    rng = random.Random(1)
    texts = [" ".join(["w"] * rng.randrange(0, 200)) for _ in range(900)]
    names = [None, "b", "a", "é", "tiny"]
    rows = [(i, t, "en", "tiny" if i < 5 else names[min(3, int(rng.random() ** 2 * 4))], 0) for i, t in enumerate(texts)]
    docs = spark.createDataFrame(rows, DOCS)
    got = mixing.mix(docs).persist()
    sizes = defaultdict(int)
    for _, t, _, s, _ in rows:
        sizes[s] += len(t.split())
    want, source = targets(sizes), {r[0]: r[3] for r in rows}
    taken = defaultdict(int)
    for r in got.collect():
        s = source[r["doc_id"]]
        assert r["source_size"] == sizes[s] and r["target"] == pytest.approx(want[s])
        assert r["taken"] <= 3 * r["size"] and r["taken"] == r["copies"] * r["size"]
        taken[s] += r["taken"]
    assert got.count() == len(rows)
    for s in sizes:
        assert abs(taken[s] - want[s]) <= 200
    assert mixing.mix(docs.repartition(7)).select("doc_id", "taken").exceptAll(got.select("doc_id", "taken")).isEmpty()
    made = mixing.mixed(docs)
    assert made.columns == docs.columns and made.count() == got.agg(F.sum("copies")).first()[0]


@pytest.mark.parametrize("n", [5, 50, 500])
def test_mix_takes_each_document_at_its_rate(spark, n):
    """900 sources that are alike but for ids stand for 300 draws at each of the three rates. Draws of one source hang together, so
    the bound on the mean square deviation is a loose one."""
    sizes = [1 + int(400 * ((7 * j) % n / n) ** 3) for j in range(n)]
    sizes[0] = 3000  # one that is far longer than all others
    own = spark.createDataFrame([(j, " ".join(["w"] * s)) for j, s in enumerate(sizes)], "j bigint, text string")
    names = spark.range(900).select(F.format_string("s%03d", "id").alias("source"), F.col("id").alias("s"))
    docs = names.crossJoin(F.broadcast(own)).select((F.col("s") * n + F.col("j")).alias("doc_id"), "text", "source")
    got = mixing.mix(docs).select((F.col("doc_id") % n).alias("j"), "source", "copies", "taken", (F.col("target") / F.col("source_size")).alias("rate"), "target").toPandas()
    got["rate"] = got["rate"].round(9)
    means = got.groupby(["rate", "j"])["copies"].agg(["mean", "count"]).reset_index()
    assert set(means["count"]) == {300} and len(set(means["rate"])) == 3
    for rate, own in means.groupby("rate"):
        part = rate % 1
        sigma = (part * (1 - part) / 300) ** 0.5 + 1e-9
        off = (own["mean"] - rate) / sigma
        assert off.abs().max() <= 5 and (n == 5 or (off * off).mean() <= 1.6)
    missed = (got.groupby("source")["taken"].sum() - got.groupby("source")["target"].first()).abs()
    assert missed.max() <= max(sizes) and (n < 50 or missed.median() <= 400)


def test_mix_differs_by_seed(spark):
    docs = spark.createDataFrame([(i, "w " * 10, None, "a" if i < 200 else "b", 0) for i in range(260)], DOCS)
    runs = [{r["doc_id"]: r["copies"] for r in mixing.mix(docs, seed=s).collect()} for s in range(2)]
    assert runs[0] != runs[1] and all(sum(r.values()) == pytest.approx(260, abs=3) for r in runs)


def test_mix_awkward_rows(awkward):
    got = mixing.mix(awkward)
    assert got.count() == awkward.count() and got.filter("taken < 0 OR taken > 3 * size").isEmpty()
    assert mixing.mixed(awkward).columns == awkward.columns


def fingerprint(text):
    words = WS.sub(" ", re.sub("[A-Z]", lambda m: m[0].lower(), text or "")).split(" ")
    words = [w for w in words if w]
    if not words:
        return 0
    h = [xxhash.xxh64_intdigest(" ".join(words[i : i + 3]).encode(), 42) for i in range(max(1, len(words) - 2))]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def components(fps):
    root = {i: i for i in fps}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = sorted(fps)
    for n, i in enumerate(ids):
        for j in ids[n + 1 :]:
            if (fps[i] ^ fps[j]).bit_count() <= 3:
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return {i: find(i) for i in ids}


def test_simhash_by_brute_force(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    fps = {r["doc_id"]: fingerprint(r["text"]) for r in docs.collect()}
    want = components(fps)
    got = queries.queries()["op5_simhash_near_dedup"](spark, sf).collect()
    assert {(r["doc_id"], r["fingerprint"], r["component_id"]) for r in got} == {(i, f"{fps[i]:016x}", want[i]) for i in fps}


def test_simhash_awkward_rows(awkward):
    got = simhash.near_components(awkward)
    assert got.count() == awkward.count()
    for r in got.join(awkward.select("doc_id", "text"), "doc_id").collect():
        assert int(r["fingerprint"], 16) == fingerprint(r["text"])
    assert simhash.near_deduplicated(awkward).columns == awkward.columns


def test_links_of_a_dense_cluster(spark):
    import numpy as np

    rng = np.random.default_rng(5)
    base = int(rng.integers(1 << 62))
    fps = {i: base ^ sum(1 << int(b) for b in rng.choice(64, rng.integers(0, 6), replace=False)) for i in range(250)}
    fps |= {1000 + i: int(x) for i, x in enumerate(rng.integers(0, 1 << 62, 200))}
    signed = {i: x - (1 << 64) if x >= 1 << 63 else x for i, x in fps.items()}
    found = connected_components(simhash.near_links(spark.createDataFrame([(x,) for x in set(signed.values())], "fp long").repartition(5)))
    of = {r["node"]: r["root"] for r in found.collect()}
    want = components(fps)
    groups = defaultdict(set)
    for i, x in signed.items():
        groups[want[i]].add(of.get(x, x))
    assert all(len(g) == 1 for g in groups.values()) and len({min(g) for g in groups.values()}) == len(groups)


def test_long_lists_by_flips_equal_pairwise(monkeypatch):
    import numpy as np

    rng = np.random.default_rng(9)
    base = np.uint64(rng.integers(1 << 62))
    members = np.unique(np.array([base ^ np.uint64(sum(1 << int(b) for b in rng.choice(24, rng.integers(0, 9), replace=False))) for _ in range(400)], dtype=np.uint64))
    links = simhash._links_by_flips(members, (3, 4, 5, 6, 7))
    assert all((int(a) ^ int(b)).bit_count() <= 3 for a, b in links)
    want = components({i: int(x) for i, x in enumerate(members)})
    at = {int(x): i for i, x in enumerate(members)}
    root = list(range(len(members)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in links:
        p, q = find(at[int(a)]), find(at[int(b)])
        root[max(p, q)] = min(p, q)
    assert [find(i) for i in range(len(members))] == [want[i] for i in range(len(members))]


def test_lists_over_the_limits_find_the_same_links(spark):
    import numpy as np

    rng = np.random.default_rng(8)
    base = int(rng.integers(1 << 62))
    fps = {i: base ^ sum(1 << int(b) for b in rng.choice(64, rng.integers(0, 5), replace=False)) for i in range(400)}
    signed = spark.createDataFrame([(x - (1 << 64) if x >= 1 << 63 else x,) for x in set(fps.values())], "fp long").repartition(3)
    want = components(fps)
    for longest in (20, 1 << 20):
        found = {r["node"]: r["root"] for r in connected_components(simhash.near_links(signed, longest)).collect()}
        groups = defaultdict(set)
        for i, x in fps.items():
            x = x - (1 << 64) if x >= 1 << 63 else x
            groups[want[i]].add(found.get(x, x))
        assert all(len(g) == 1 for g in groups.values()) and len({min(g) for g in groups.values()}) == len(groups)


def test_a_long_list_is_refined(monkeypatch):
    import numpy as np

    rng = np.random.default_rng(3)
    base = np.uint64(rng.integers(1 << 62))
    free = [b for p in (0, 2, 5, 7) for b in range(8 * p, 8 * p + 8)]
    members = np.unique(np.array([base ^ np.uint64(sum(1 << int(b) for b in rng.choice(free, rng.integers(0, 6), replace=False))) for _ in range(700)], dtype=np.uint64))
    want = components({i: int(x) for i, x in enumerate(members)})
    at = {int(x): i for i, x in enumerate(members)}
    for most in (10, 100):
        monkeypatch.setattr(simhash, "PAIRWISE", most)
        links = simhash.links_of_list(members, simhash.CHOICES.index((1, 3, 4, 6)))
        assert all((int(a) ^ int(b)).bit_count() <= 3 for a, b in links)
        root = list(range(len(members)))

        def find(x):
            while root[x] != x:
                x = root[x]
            return x

        for a, b in links:
            p, q = find(at[int(a)]), find(at[int(b)])
            root[max(p, q)] = min(p, q)
        # pairs of a long list share the list's bytes, so its links span all components within it
        assert [find(i) for i in range(len(members))] == [want[i] for i in range(len(members))]


def test_the_count_drops_pairs_that_meet(spark):
    import numpy as np

    base = np.uint64(0x0123456789ABCDEF)
    apart = base ^ np.uint64(0x0101010100000000)  # four bytes are shared, four differ in a bit each
    assert simhash.tally(np.array([base ^ apart])).tolist() == [4]
    assert len(simhash.links_of_list(np.sort(np.array([base, apart], dtype=np.uint64)), simhash.CHOICES.index((0, 1, 2, 3)))) == 0
    near = base ^ np.uint64(0x0001010100000000)
    assert len(simhash.links_of_list(np.sort(np.array([base, near], dtype=np.uint64)), simhash.CHOICES.index((0, 1, 2, 3)))) == 1


def test_long_texts_are_read_in_blocks(monkeypatch):
    monkeypatch.setattr(simhash, "BLOCK", 50)
    for text in (LONG[:9000], "a b", "a", "", " x\t", "word " * 40, "é" * 300 + " b c d e", None):
        assert simhash.fingerprint(text) == fingerprint(text)


NAMES = ["sha", "maybe", "hit", "doc", "id", "_id", "_w0", "_k0", "_s0", "_drop", "_words", "_full", "_lines", "_at", "_copies", "copies", "text_hash", "root", "fp", "drop", "_doc", "N_WORDS"]


def test_no_name_of_a_column_clashes(spark):
    from tastegrid.llm import shingle_dedup

    prose = " ".join(f"Some{i} clean{i} prose" for i in range(30)) + "."
    rows = [(1, prose, "a"), (1, prose, "a"), (2, prose + " ", "a"), (3, prose.replace("Some7", "Other"), "b"), (None, "short", None), (None, "short", None)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, source string").select("*", *[F.lit(f"own {n}").alias(n) for n in NAMES])
    for made in (exact_dedup.deduplicated(docs), simhash.near_deduplicated(docs), shingle_dedup.near_deduplicated(docs), mixing.mixed(docs), line_quality.cleaned(docs)):
        assert made.columns == docs.columns
        assert all(r[n] == f"own {n}" for r in made.collect() for n in NAMES)
    judged = line_quality.line_quality(docs)
    assert all(r[n] == f"own {n}" for r in judged.collect() for n in NAMES if n != "N_WORDS")
    assert exact_dedup.deduplicated(docs).count() == 3


def test_one_row_of_each_component_stays_whatever_ids_repeat(spark):
    from tastegrid.llm import shingle_dedup

    a, b = (" ".join(f"{w}{i}" for i in range(60)) for w in "ab")
    docs = spark.createDataFrame([(5, a), (3, b), (5, b), (7, a), (9, "c"), (9, "c"), (9, "c"), (None, b), (None, "d"), (None, "d")], "doc_id bigint, text string")
    for way in (simhash, shingle_dedup):
        got = sorted((str(r["doc_id"]), r["text"]) for r in way.near_deduplicated(docs).collect())
        assert got == sorted([("5", a), ("3", b), ("9", "c"), ("None", "d")])


def test_components_of_a_path_and_a_star(spark):
    edges = [(i, i + 1) for i in range(40)] + [(100, i) for i in range(101, 140)] + [(7, 7)]
    got = {r["node"]: r["root"] for r in connected_components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert all(got[i] == 0 for i in range(1, 41)) and all(got[i] == 100 for i in range(101, 140))
