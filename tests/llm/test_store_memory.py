"""What the token store does about the memory of executors."""

from __future__ import annotations

import pyarrow as pa

from tastegrid.llm import pieces, shared, token_store


def test_a_store_is_written_in_small_batches_over_small_heaps(spark, tmp_path, monkeypatch):
    asked, chunked, stored = [], token_store._chunked, token_store._stored_once

    def small(function, most):
        def run(batches):
            def watched():
                for batch in batches:
                    assert batch.num_rows <= most, f"{batch.num_rows} rows in a batch"
                    yield batch

            return function(watched())

        return run

    monkeypatch.setattr(token_store, "_chunked", lambda path: small(chunked(path), shared.BATCH_ROWS))
    monkeypatch.setattr(token_store, "_stored_once", small(stored, shared.BATCH_ROWS))
    monkeypatch.setattr(token_store, "give_back_heaps", lambda s: asked.append((tmp_path / "store/objects").exists()), raising=False)
    docs = spark.range(0, 2 * shared.BATCH_ROWS + 500, 1, 1).selectExpr("id AS doc_id", "concat('number ', id) AS text")
    before = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    token_store.write_store(docs, f"file://{tmp_path}/store", token_store.public_file())
    assert token_store.documents(spark, f"file://{tmp_path}/store").count() == docs.count()
    assert asked == [False, True] and spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch") == before


def test_batches_are_gathered_and_cut_by_bytes():
    texts = ["a" * n for n in (3, 4, 5, 40, 1, 1, 9)] + [None, "", "b" * 11, None]
    whole = pa.RecordBatch.from_arrays([pa.array(range(len(texts))), pa.array(texts)], names=["row", "text"])
    for rows in (1, 2, 3, len(texts)):
        got = list(pieces.gathered((whole.slice(k, rows) for k in range(0, len(texts), rows)), 1, 12))
        assert [x for b in got for x in b.to_pylist()] == whole.to_pylist()
        assert all(b.num_rows == 1 or sum(len(t or "") for t in b.column(1).to_pylist()) <= 12 for b in got)
    assert [b.num_rows for b in pieces.gathered((whole.slice(k, 1) for k in range(len(texts))), 1, 12)] == [3, 1, 5, 2]
    assert list(pieces.gathered(iter([whole.slice(0, 0)]), 1)) == []
