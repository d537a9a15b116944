"""HTML, BPE, toxicity, shards, archives and the token store, against libraries, round trips and held-out labels."""

from __future__ import annotations

import io
import random
import zlib

import numpy as np
import pyarrow as pa
import pytest
import tiktoken
from pyspark.sql import functions as F

from tastegrid.llm import arc_warc, byte_bpe, compaction, html_main, queries, token_store, toxicity
from tastegrid.llm.pieces import Cache, Known

DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint"
ODD = [None, "", " ", "  a", "a  b", " a b ", "a\n b", "a \nb", "tab\tx  ", "\x00 a", "<|endoftext|> hi", "x" * 3000, "ab" * 200 + " yes", "日本語テキスト" * 80, "it's we'll  don't", "12 34  56\n\n\n 7", "🙂 🙂🙂  ", "a\x85 b", "\x1c a"]


@pytest.fixture(scope="module")
def odd(spark):
    rng = random.Random(1)
    texts = ODD + ["".join(rng.choice(" \n\tab'sé1.🙂") for _ in range(rng.randrange(40))) for _ in range(200)]
    rows = [(i, t, None, "s", None) for i, t in enumerate(texts)] + [(5, " a b ", None, None, 1), (None, "null id", None, None, 1)]
    return spark.createDataFrame(rows, DOCS).repartition(3).persist()


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DOCS)


# HTML

PAGE = """<!doctype html><html><head><title>T</title><style>p{}</style><script>var a="</p><p>x";</script></head>
<body class="has-sidebar"><div id="cookie-banner">We use cookies <button>OK</button></div><header><h1>Site</h1><a href=/>Home</a></header>
<nav><ul><li><a href=/a>One</a><li><a href=/b>Two</a></ul></nav>
<div class="sidebar"><p>Another story that is long enough to be a paragraph of its own, it really is.</p></div>
<div class="content"><h2>Title</h2><p>First &amp; <b>bold</b>
 text.<p>Second &#8212; short.</p><ul><li>item one<li>item two</ul><blockquote>Quoted</blockquote></div>
<section id="comments"><p>I think that this is a great article, and I have read it twice.</p></section>
<form><p>Name</p><input></form><footer><p>All rights reserved by the owner of this long footer text.</p></footer></body></html>"""


def test_main_text():
    assert html_main.main_text(PAGE) == "Title\n\nFirst & bold text.\n\nSecond — short.\n\nitem one\n\nitem two\n\nQuoted"


@pytest.mark.parametrize("source", [None, "", "<", "<p", "a < b", "</p>", "<p>", "<!-- x", "<script>", "<div " * 50, "plain text without any markup but long enough to stand"])
def test_broken_pages_do_not_crash(source):
    assert isinstance(html_main.main_text(source), str)


@pytest.mark.parametrize("attributes", ['title="the hidden valley"', 'data-hidden="false"', "data-x='a hidden b'", "title=hidden", 'title="x style=display:none y"', 'data-role="navigation"', '=hidden', "aria-hidden=false"])
def test_words_inside_other_attributes_hide_nothing(attributes):
    text = "A paragraph that is long enough to be the text of this page, and it says so twice."
    assert html_main.main_text(f"<article {attributes}><p>{text}</p></article>") == text


@pytest.mark.parametrize("attributes", ["hidden", "HIDDEN=''", "title='a' hidden", 'aria-hidden = "true"', "style='color:red; display: none'", "a=b/hidden hidden/"])
def test_hidden_elements_are_left_out(attributes):
    text = "A paragraph that is long enough to be the text of this page, and it says so twice."
    assert html_main.main_text(f"<article><p>{text}</p><div {attributes} ><p>{text}</p></div></article>") == text


@pytest.mark.parametrize("part", ["<a ", '<a "', "<a 'x' ", "<![CDATA[", "<!-- ", "<!", "<i>", "<div>x", "</x>", "<p>y</b>", "<", "<b><p>", "&", '<a href="'])
def test_long_broken_pages_take_time_in_proportion(part):
    import time

    text = "A paragraph that is long enough to be the text of this page, and it says so twice."
    began = time.process_time()
    for end in ("", ">", "'>", '">'):
        html_main.main_text(f"<article><p>{text}</p></article>" + part * 20_000 + end)
    assert time.process_time() - began < 20


def test_planted_articles_come_out_whole():
    """Pages of many makes around an article that is known word by word."""
    rng = random.Random(7)
    word = lambda: "".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(rng.randrange(2, 9)))
    prose = lambda n: " ".join(word() for _ in range(n)).capitalize() + "."
    links = lambda n: "".join(f"<li><a href='/{word()}'>{word()}</a></li>" for _ in range(n))
    exact = 0
    for k in range(60):
        parts = [f"<h1>{prose(5)}</h1>"] + [f"<p>{prose(rng.randrange(12, 80))}</p>" for _ in range(rng.randrange(2, 9))]
        want = [p[p.index(">") + 1 : p.rindex("<")] for p in parts]
        own = ["<article>%s</article>", "<main><div class='content'>%s</div></main>", "<div id='main-content'>%s</div>", "<div class='post-body'>%s</div>"][k % 4] % "\n".join(parts)
        page = f"<html><head><title>{prose(4)}</title><script>var x='<p>{prose(9)}</p>';</script></head><body><header><a href='/'>{word()}</a></header><nav><ul>{links(8)}</ul></nav>"
        page += f"<div class='cookie-notice'><p>{prose(20)}</p></div>{own}<aside class='sidebar'><h3>{prose(3)}</h3><ul>{links(6)}</ul></aside>"
        page += f"<div class='comments'><p>{prose(25)}</p></div><form><label>{prose(4)}</label><input></form><footer><p>{prose(18)}</p></footer></body></html>"
        got = html_main.main_text(page)
        exact += got == "\n\n".join(want)
        kept = set(got.split("\n\n"))
        assert len(kept & set(want)) >= len(want) - 1 and len(kept - set(want)) <= 1
    assert exact >= 57


def test_cut_is_the_cheapest_labelling():
    rng = random.Random(4)
    for _ in range(60):
        n = rng.randrange(1, 8)
        ends = [(rng.choice([0, rng.random() * 3]), rng.choice([0, rng.random() * 3])) for _ in range(n)]
        edges = [(a, b, rng.random()) for a in range(n) for b in range(a + 1, n) if rng.random() < 0.5]
        cost = lambda x: sum(e[0] if not k else e[1] for e, k in zip(ends, x)) + sum(w for a, b, w in edges if x[a] != x[b])  # noqa: E731,B023
        best = min(cost([m >> i & 1 == 1 for i in range(n)]) for m in range(1 << n))
        assert cost(html_main.minimum_cut(n, ends, edges)) == pytest.approx(best)


def test_pages_query(spark, sf):
    got = queries.queries()["op1_html_main_text"](spark, sf).collect()
    pages = {r["page_id"]: r for r in spark.read.parquet(f"{sf}/pages.parquet").collect()}
    assert len(got) == len(pages)
    for r in got:
        assert r["n_chars"] == len(r["text"]) > 0 and r["url"] == pages[r["page_id"]]["url"] and "<" not in r["text"].replace("&lt;", "")
    rows = spark.createDataFrame([(None, None, None, "x"), (1, "u", "", "y")], "page_id bigint, url string, html string, text string")
    assert [r["text"] for r in html_main.extract(rows).collect()] == ["", ""]


# BPE and store


def test_bpe_equals_tiktoken(odd):
    path, pattern = byte_bpe.public_files()
    enc = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=byte_bpe.read_ranks(path), special_tokens={})
    clash = odd.withColumn("ids", F.lit(1)).withColumn("decoded", F.lit("x"))
    got = byte_bpe.encode(clash, path, pattern)
    for r in got.collect():
        assert r["ids"] == enc.encode_ordinary(r["text"] or "") and r["decoded"] == (r["text"] or "").encode()
    back = byte_bpe.decode(got.select("doc_id", "text", "ids"), path, pattern)
    assert all(r["decoded"] == (r["text"] or "").encode() for r in back.collect())


def test_bpe_query(spark, sf):
    import hashlib

    path, pattern = byte_bpe.public_files()
    enc = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=byte_bpe.read_ranks(path), special_tokens={})
    texts = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    for r in queries.queries()["op7_byte_bpe"](spark, sf).collect():
        ids = enc.encode_ordinary(texts[r["doc_id"]])
        assert r["n_tokens"] == len(ids) and r["ids_sha256"] == hashlib.sha256(np.array(ids, dtype="<u4").tobytes()).hexdigest()
        assert r["decoded_sha256"] == hashlib.sha256(texts[r["doc_id"]].encode()).hexdigest()


def test_cache_keeps_what_is_used():
    cache, made = Cache(3), []
    make = lambda new: [made.append(k) or k.upper() for k in new]
    for k in "abcdaeafag":
        assert cache.fill({k}, make)[k] == k.upper()
    assert made.count("a") == 1


def test_known_keys_are_bounded_and_right():
    known, asked = Known(most=3, longest=4), []

    def make(keys):
        asked.extend(keys.to_pylist())
        return pa.array([[len(k)] for k in keys.to_pylist()], pa.list_(pa.int64()))

    for keys in (["a", "bb", "too long"], ["bb", "ccc", "too long"], ["d", "e", "f"], [], ["bb"]):
        assert known.ids_of(pa.array(keys, pa.string()), make).to_pylist() == [[len(k)] for k in keys]
    assert asked == ["a", "bb", "too long", "ccc", "too long", "d", "e", "f", "bb"] and len(known.keys) == 3


def test_empty_tables(empty, spark):
    path, pattern = byte_bpe.public_files()
    assert byte_bpe.encode(empty, path, pattern).isEmpty() and byte_bpe.digests(empty, path, pattern).isEmpty()
    assert token_store.stored_documents(empty, token_store.public_file()).isEmpty()
    pages = spark.createDataFrame([], "page_id bigint, url string, html string")
    assert arc_warc.archived(pages).isEmpty() and html_main.extract(pages).isEmpty()
    assert compaction.stored_rows(empty).isEmpty()
    model = toxicity.learn(empty, spark.createDataFrame([], "doc_id bigint, quality int, toxic int"))
    assert toxicity.toxicity(empty, model).isEmpty()


def check_store(got, rows):
    from tokenizers import Tokenizer

    tool = Tokenizer.from_file(token_store.public_file())
    at = 0
    got = sorted(got, key=lambda r: r["start"])
    assert len(got) == len(rows)
    key = lambda r: (r[0] is not None, r[0] or 0)
    for r, (doc_id, text) in zip(got, sorted(rows, key=key)):
        assert r["doc_id"] == doc_id and r["start"] == at
        ids = tool.encode(text or "", add_special_tokens=False).ids + [token_store.END]
        assert (r["n_tokens"], r["ids_crc32"]) == (len(ids), zlib.crc32(np.array(ids, dtype="<u4").tobytes()))
        at += r["n_tokens"]


def test_token_store(spark, odd, tmp_path):
    tool = token_store.encoder(token_store.public_file())
    unique = odd.dropDuplicates(["doc_id"])
    check_store(token_store.stored_documents(unique, token_store.public_file(), path=f"{tmp_path}/s").collect(), [(r["doc_id"], r["text"]) for r in unique.collect()])
    manifest = spark.read.parquet(f"{tmp_path}/s/manifest").collect()
    top = max(manifest, key=lambda r: r["level"])
    assert top["n_docs"] == unique.count() == sum(r["n_docs"] for r in manifest if r["level"] == 1) and top["width"] == 2
    token_store.verify(spark, f"{tmp_path}/s")
    ids = {r["doc_id"]: r["ids"] for r in token_store.read_ids(spark, f"{tmp_path}/s").collect()}
    for r in unique.collect():
        assert ids[r["doc_id"]] == np.array([*tool.tool.encode(r["text"] or "", add_special_tokens=False).ids, 2], dtype="<u4").tobytes()


def test_token_store_equals_a_fresh_tokenizer(odd):
    from tokenizers import Tokenizer

    path = token_store.public_file()
    fresh, own = Tokenizer.from_file(path), token_store.encoder(path)
    texts = ["a <|endoftext|> hi", "<|endoftext|>", "x<|endoftext|>y z", "<|endoftext|><|endoftext|>", " <|endoftext|>  b", "<|endoftext| > a", *[r["text"] or "" for r in odd.collect()]]
    for text, ids in zip(texts, own.encode(pa.array(texts))):
        assert ids.tolist() == [*fresh.encode(text, add_special_tokens=False).ids, token_store.END]
    assert own.encode(pa.array(texts[:1]))[0].tolist() == [64, 220, 50256, 23105, token_store.END]


def test_added_tokens_with_spaces(tmp_path):
    from tokenizers import AddedToken, Tokenizer

    path = token_store.public_file()
    tool = Tokenizer.from_file(path)
    tool.add_tokens([AddedToken("two words", normalized=False)])
    tool.save(f"{tmp_path}/t.json")
    texts = ["has two words in it", "twowords", "two  words"]
    for text, ids in zip(texts, token_store.Encoder(f"{tmp_path}/t.json").encode(pa.array(texts))):
        assert ids.tolist() == [*tool.encode(text, add_special_tokens=False).ids, token_store.END]


def test_chunks_are_stored_once_and_damage_is_found(spark, tmp_path):
    long = " ".join(f"word{i}" for i in range(4000))
    docs = spark.createDataFrame([(i, long if i % 2 else long + f" tail {i}", None, None, 0) for i in range(12)], DOCS).repartition(4)
    token_store.write_store(docs, f"{tmp_path}/s", token_store.public_file())
    objects = spark.read.parquet(f"{tmp_path}/s/objects")
    stored = objects.filter("payload IS NOT NULL")
    assert stored.count() == stored.select("name").distinct().count() < objects.count() / 4
    broken = objects.withColumn("payload", F.when(F.col("seq") == 1, F.unhex(F.lit("00"))).otherwise(F.col("payload")))
    broken.write.parquet(f"{tmp_path}/t/objects")
    with pytest.raises(Exception, match="does not match its name"):
        token_store.recipes(spark, f"{tmp_path}/t", 2).collect()


@pytest.mark.parametrize("column", ["doc_id", "start", "n_tokens", "ids_crc32", "root", "no"])
def test_a_damaged_table_of_documents_is_found(spark, tmp_path, monkeypatch, column):
    monkeypatch.setattr(token_store, "FAN", 4)
    docs = spark.createDataFrame([(i, f"text of document {i}", None, None, 0) for i in range(40)], DOCS)
    token_store.write_store(docs, f"{tmp_path}/s", token_store.public_file())
    good = spark.read.parquet(f"{tmp_path}/s/documents")
    assert spark.read.parquet(f"{tmp_path}/s/manifest").agg(F.max("level")).first()[0] == 3
    token_store.verify(spark, f"{tmp_path}/s")
    changed = F.reverse(column) if column == "root" else F.col(column) + 1
    good.withColumn(column, F.when(F.col("doc_id") == 17, changed).otherwise(F.col(column))).write.parquet(f"{tmp_path}/t/documents")
    spark.read.parquet(f"{tmp_path}/s/manifest").write.parquet(f"{tmp_path}/t/manifest")
    with pytest.raises(token_store.Damaged):
        token_store.documents(spark, f"{tmp_path}/t")


def test_a_damaged_manifest_or_a_lost_document_is_found(spark, tmp_path):
    docs = spark.createDataFrame([(i, f"text of document {i}", None, None, 0) for i in range(40)], DOCS)
    token_store.write_store(docs, f"{tmp_path}/s", token_store.public_file())
    good, manifest = (spark.read.parquet(f"{tmp_path}/s/{x}") for x in ("documents", "manifest"))
    good.write.parquet(f"{tmp_path}/t/documents")
    manifest.withColumn("hash", F.when(F.col("level") == 1, F.reverse("hash")).otherwise(F.col("hash"))).write.parquet(f"{tmp_path}/t/manifest")
    good.filter("doc_id <> 39").write.parquet(f"{tmp_path}/u/documents")
    manifest.write.parquet(f"{tmp_path}/u/manifest")
    for folder in "tu":
        with pytest.raises(token_store.Damaged):
            token_store.documents(spark, f"{tmp_path}/{folder}")


def test_a_tokenizer_of_another_kind_is_not_cut(spark, tmp_path):
    from tokenizers import Tokenizer

    path = token_store.public_file("word_bpe_49k.json")
    fresh, own = Tokenizer.from_file(path), token_store.Encoder(path)
    assert not own.cuts
    for text, ids in zip(["Hello  big world", ""], own.encode(pa.array(["Hello  big world", ""]))):
        assert ids.tolist() == [*fresh.encode(text, add_special_tokens=False).ids, token_store.END]


def test_the_width_of_ids_is_read_from_the_manifest(spark, tmp_path):
    payload = np.array([70_000, 3], dtype="<u4").tobytes()
    name = token_store.name_of(payload)
    objects = spark.createDataFrame([(0, 1, 0, 2, name, payload, token_store.root_of([name]))], token_store._OBJECT_DDL)
    objects.write.parquet(f"{tmp_path}/s/objects")
    token_store._index(spark, f"{tmp_path}/s", 4)
    token_store.verify(spark, f"{tmp_path}/s")
    assert token_store.documents(spark, f"{tmp_path}/s").first()["ids_crc32"] == zlib.crc32(payload)
    assert bytes(token_store.read_ids(spark, f"{tmp_path}/s").first()["ids"]) == payload


def test_crc_of_parts():
    rng = np.random.default_rng(0)
    texts = [[rng.integers(0, 256, rng.integers(1, n), dtype=np.uint8).tobytes() for _ in range(rng.integers(1, 6))] for n in (2, 60, 70_000) for _ in range(10)]
    flat, begins = [p for t in texts for p in t], np.cumsum([0, *map(len, texts)])[:-1]
    got = token_store.crc_combined(np.array([zlib.crc32(p) for p in flat]), np.array([len(p) for p in flat]), begins)
    assert got.tolist() == [zlib.crc32(b"".join(t)) for t in texts]


def test_boundaries_follow_content():
    rng = np.random.default_rng(2)
    ids = rng.integers(0, 50_000, 30_000).astype(np.uint16)
    ends = token_store.boundaries(ids)
    assert ends[-1] == len(ids) and all(0 < b - a <= token_store.MOST for a, b in zip([0, *ends], ends))
    shifted = token_store.boundaries(np.concatenate((rng.integers(0, 50_000, 777).astype(np.uint16), ids)))
    assert len({e - 777 for e in shifted} & set(ends)) > 0.8 * len(ends)


# archives


def test_archives(spark):
    big, small = "<p>" + "é" * 600, "<p>tiny"
    rows = [(1, "http://a/x y", big), (7, "http://b", big), (3, None, big), (4, "u", small), (5, "u", small), (None, "n", None), (None, "n", big), (7, "http://b", big)]
    pages = spark.createDataFrame([(*r, 1) for r in rows], "page_id bigint, url string, html string, extra int").repartition(3)
    got = arc_warc.archived(pages).collect()
    assert len(got) == len(rows)
    kinds = sorted((r["record_type"], r["refers_to"] or 0) for r in got if r["payload_bytes"] >= 1000)
    assert kinds == [("response", 0)] + [("revisit", 7)] * 4
    assert all(r["record_type"] == "response" and r["refers_to"] is None for r in got if r["payload_bytes"] < 1000)


def test_archives_of_many_tiny_pages_are_split(spark, tmp_path, monkeypatch):
    monkeypatch.setattr(arc_warc, "FILE_RECORDS", 40)
    from tastegrid.llm.arc_warc import _write_arcs

    batch = pa.record_batch({"page_id": pa.array(range(100)), "url": pa.array(["u"] * 100), "html": pa.array([""] * 100)})
    rows = [r for b in _write_arcs(f"{tmp_path}/arc")(iter([batch])) for r in b.to_pylist()]
    assert len({r["arc"] for r in rows}) == 3 and len(rows) == 100


@pytest.mark.parametrize("version", [1, 2])
def test_arc_round_trip(version):
    block = arc_warc.http_block(9, b"body\n\nmore")
    data = arc_warc.member(arc_warc.arc_start("f", version)) + arc_warc.member(arc_warc.arc_record(version, "f", 5, "http://with space/x", arc_warc.STAMP, block))
    ((offset, fields, back),) = list(arc_warc.read_arc(io.BytesIO(data)))
    assert back == block and fields["URL"] == "http://with space/x" and offset > 0
    record = arc_warc.member(arc_warc.warc_record("f", 5, fields, back, None))
    ((head, again),) = list(arc_warc.read_warc(io.BytesIO(record)))
    assert again == block and head["WARC-Date"] == "2026-01-01T00:00:00Z" and head["WARC-Type"] == "response"
    with pytest.raises(ValueError):
        list(arc_warc.read_arc(io.BytesIO(data[:-9])))
    with pytest.raises(ValueError):
        arc_warc.parse_arc_line("too few", version)


# shards


def test_shards(spark, odd, tmp_path):
    store = compaction.ShardStore(spark, f"{tmp_path}/store")
    for _ in range(3):
        store.append(odd)
    before = store.shards()
    assert len(before) == 9 and store.versions() == [1, 2, 3]
    assert store.compact(target=1 << 20) == 4 and len(store.shards()) < 9
    assert store.compact(target=1 << 20) is None
    same = store.read().drop("_shard", "_tier")
    assert same.exceptAll(odd.unionByName(odd).unionByName(odd)).isEmpty() and same.count() == 3 * odd.count()
    assert store.read(1).count() == odd.count()
    assert store.vacuum() == 0 and store.vacuum(older_than=0) == 9 and store.read().count() == 3 * odd.count()


def test_only_one_writer_commits_a_version(spark, odd, tmp_path):
    a, b = (compaction.ShardStore(spark, f"{tmp_path}/store") for _ in range(2))
    seen = a.versions()
    b.append(odd)
    with pytest.raises(RuntimeError):
        a._commit(seen, [])
    assert a.read().count() == odd.count()
    with pytest.raises(ValueError):
        a.append(odd.withColumn("_tier", F.lit(1)))


def test_arrivals_may_differ_in_their_columns(spark, tmp_path):
    store = compaction.ShardStore(spark, f"{tmp_path}/store")
    for k in range(6):
        store.append(spark.createDataFrame([(k, f"x{k}")], "id bigint, x string" if k % 2 else "id bigint, y string"))
    want = {(k, f"x{k}" if k % 2 else None, None if k % 2 else f"x{k}") for k in range(6)}
    rows = lambda: {(r["id"], r["x"], r["y"]) for r in store.read().collect()}
    assert rows() == want and store.settle(1 << 20) == 7 and rows() == want


def test_a_commit_without_a_word_is_passed_over(spark, odd, tmp_path):
    store = compaction.ShardStore(spark, f"{tmp_path}/store")
    store.append(odd)
    store._fs.create(store._path(f"{tmp_path}/store/commits/v0000000002"), False).close()
    assert store.versions() == [1] and store.read().count() == odd.count()
    assert store.append(odd) == 3 and store.versions() == [1, 3] and store.read().count() == 2 * odd.count()


def test_plan_of_tiers():
    s = lambda n, size: compaction.Shard("w", str(n), compaction.tier_of(size), size)
    small, large = [s(i, 1000) for i in range(5)], [s(9, compaction.TARGET)]
    assert compaction.planned(small + large) == [small] and compaction.planned(small[:3]) == []


# toxicity


def test_toxicity_on_held_out_rows(spark):
    sf = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    got = toxicity.toxicity(docs, toxicity.learn(docs, labels)).persist()
    assert got.count() == docs.count() and got.filter("score < 0 OR score > 1 OR predicted <> int(score >= 0.3)").isEmpty()
    assert got.filter(F.col("held_out") != (F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 == 2)).isEmpty()
    rows = got.filter("held_out").join(labels, "doc_id").select("score", "toxic", "predicted").toPandas()
    order = rows["score"].rank()
    pos = rows["toxic"] == 1
    auc = (order[pos].sum() - pos.sum() * (pos.sum() + 1) / 2) / (pos.sum() * (~pos).sum())
    assert auc > 0.9 and rows[pos]["predicted"].mean() > 0.6 and rows[~pos]["predicted"].mean() < 0.1


def test_forward_pass_by_loops():
    rng = np.random.default_rng(3)
    n = toxicity.FILTERS * len(toxicity.WIDTHS)
    table = rng.normal(size=(toxicity.BUCKETS, toxicity.FILTERS * sum(toxicity.WIDTHS))).astype(np.float32)
    model = toxicity.Model(table, rng.normal(size=n).astype(np.float32), rng.normal(size=n).astype(np.float32), 0.2)
    for length in (0, 1, 2, 7):
        ids = rng.integers(0, toxicity.BUCKETS, length).astype(np.int32)
        want, at = np.zeros(n), 0
        for j, w in enumerate(toxicity.WIDTHS):
            for f in range(toxicity.FILTERS):
                for i in range(length - w + 1):
                    total = sum(float(table[ids[i + s], at + s * toxicity.FILTERS + f]) for s in range(w)) + float(model.offset[j * toxicity.FILTERS + f])
                    want[j * toxicity.FILTERS + f] = max(want[j * toxicity.FILTERS + f], total)
            at += w * toxicity.FILTERS
        assert np.allclose(model.pooled(ids), want, atol=1e-4)


def test_a_doc_with_both_labels_is_toxic_and_samples_do_not_depend_on_layout(spark):
    docs = spark.createDataFrame([(i, f"good words {i % 7}" if i % 2 else f"bad words {i % 5}", "en") for i in range(120)], "doc_id bigint, text string, lang string")
    labels = spark.createDataFrame([(i, 1, 0) for i in range(120)] + [(i, 1, 1) for i in range(0, 120, 2)], "doc_id bigint, quality int, toxic int")
    a, b = (toxicity.learn(docs.repartition(k), labels.repartition(k)) for k in (1, 5))
    assert a.bias == b.bias and np.array_equal(a.weight, b.weight)
    assert a.score(["bad words 1"])[0] > a.score(["good words 1"])[0]


def test_toxicity_of_odd_rows(odd, spark):
    labels = spark.createDataFrame([(1, 1, 1), (2, 1, None), (None, 1, 1)], "doc_id bigint, quality int, toxic int")
    got = toxicity.toxicity(odd, toxicity.learn(odd, labels))
    assert got.count() == odd.count() and got.filter("score IS NULL OR isnan(score)").isEmpty()


def test_blocks_do_not_change_scores(monkeypatch):
    rng = np.random.default_rng(0)
    n = toxicity.FILTERS * len(toxicity.WIDTHS)
    model = toxicity.Model(rng.normal(size=(toxicity.BUCKETS, toxicity.FILTERS * sum(toxicity.WIDTHS))).astype(np.float32), np.zeros(n, np.float32), np.ones(n, np.float32), 0.0)
    ids = rng.integers(0, toxicity.BUCKETS, 1000).astype(np.int32)
    whole = model.pooled(ids)
    monkeypatch.setattr(toxicity, "BLOCK", 7)
    assert np.allclose(whole, model.pooled(ids))


# pipeline


def test_pipeline(spark, sf):
    """Against plain Python: DuckDB's verdicts and a plain cut of lines, texts without white space, whole sets of five-word
    shingles, the draw's own copies, tiktoken."""
    import hashlib
    import re

    import corpus_pipeline
    from helpers import duck
    from test_shingle_dedup import brute_force

    from tastegrid.llm import line_quality, mixing

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    verdicts = duck(line_quality.SQL, sf).set_index("doc_id")["kept"]
    rows = {r["doc_id"]: r for r in docs.collect() if verdicts[r["doc_id"]]}
    clean = {i: "\n".join(x for x in (r["text"] or "").split("\n") if not x.strip(" \t\n\v\f\r") or plain_line_passes(x)) for i, r in rows.items()}
    groups = {}
    for i, t in clean.items():
        groups.setdefault(re.sub(r"[\x20\x09-\x0D]", "", t), []).append(i)
    left = sorted(min(own, key=lambda i: (-len(clean[i]), i)) for own in groups.values())
    root = brute_force([(i, clean[i]) for i in left])
    left = [i for i in left if root[i] == i]
    kept = spark.createDataFrame([(i, clean[i], rows[i]["lang"], rows[i]["source"], len(clean[i])) for i in left], docs.schema)
    copies = {r["doc_id"]: r["copies"] for r in mixing.mix(kept).collect()}
    path, pattern = byte_bpe.public_files()
    enc = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=byte_bpe.read_ranks(path), special_tokens={})
    want = []
    for i in left:
        n = enc.encode_ordinary(clean[i])
        want += [(i, len(n), hashlib.sha256(np.array(n, dtype="<u4").tobytes()).hexdigest(), hashlib.sha256(clean[i].encode()).hexdigest())] * copies[i]
    got = [tuple(r) for r in corpus_pipeline.run(spark, sf).select("doc_id", "n_tokens", "ids_sha256", "decoded_sha256").collect()]
    assert len(want) > 50 and sorted(got) == sorted(want)
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality_rules", "exact_dedup", "near_dedup", "mixing", "byte_bpe"]


def plain_line_passes(line):
    """The line rules in plain Python."""
    import re

    from tastegrid.llm import line_quality as q

    words, tight = line.split(), re.sub(r"[\x20\x09-\x0D]", "", line)
    symbols = sum(c in q.SYMBOLS for c in line)
    if len(words) < 5 and not re.search(q.TERMINAL, line.rstrip(" ")):
        return False
    if symbols > 0.1 * len(tight) or sum(c in q.SEPARATORS for c in line) >= 3:
        return False
    low = line.lower()
    return not (len(words) <= 6 and re.search(q.NAVIGATION, low.lstrip(" "))) and not any(x in low for x in q.BOILERPLATE)


def test_the_pipeline_leaves_no_table_but_its_result(spark, sf, monkeypatch):
    import corpus_pipeline

    from tastegrid.llm import shared

    before = shared.made_so_far()
    assert corpus_pipeline.run(spark, sf).count() > 0
    assert shared.made_so_far() == before + 1
