"""What stages of the pipeline do about the memory of executors."""

from __future__ import annotations

import corpus_pipeline
from tastegrid.llm import shared


def collections(spark):
    beans = spark._jvm.java.lang.management.ManagementFactory.getGarbageCollectorMXBeans()
    return sum(beans.get(k).getCollectionCount() for k in range(beans.size()))


def test_heaps_are_collected_when_asked(spark):
    before = collections(spark)
    shared.give_back_heaps(spark)
    assert collections(spark) > before


def test_stages_with_workers_begin_with_small_heaps(spark, monkeypatch):
    asked = []
    monkeypatch.setattr(corpus_pipeline, "give_back_heaps", asked.append)
    docs = spark.createDataFrame([(1, "en", "web", "one two three")], "doc_id long, lang string, source string, text string")
    assert corpus_pipeline.bpe_stage(spark, docs, "").count() == 1 and asked == [spark]
