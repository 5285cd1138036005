"""The corpus pipeline as a whole, stage by stage, and the registry of the subpackage."""

from __future__ import annotations

from conftest import SF

import corpus_pipeline
from interplay.llm import entries
from interplay.llm.common import written


def test_stages(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").withColumn("extra", __import__("pyspark").sql.functions.lit("x"))
    columns, counts = docs.columns, [docs.count()]
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = written(stage(spark, docs, SF), name)
        assert docs.columns == columns
        counts.append(docs.count())
    assert counts == sorted(counts, reverse=True) and counts[-1] > 0.5 * counts[0]
    assert docs.select("text").distinct().count() == counts[-1]
    packed = corpus_pipeline.STAGES[-1][1](spark, docs, SF)
    assert packed.select("doc_id").distinct().count() == counts[-1]


def test_near_copies_that_line_removal_has_cut(spark):
    """Of copies that lost what they share, the first stays; a text that only lost lines is no copy of another such one."""
    import random

    from interplay.llm import order_minhash

    rng = random.Random(1)
    lines = [[f"w{rng.randrange(10**6)}" for _ in range(12)] for _ in range(20)]
    edited = [["edit", *x[1:]] if i % 4 == 0 else x for i, x in enumerate(lines)]
    text = lambda ls: "\n".join(" ".join(x) for x in ls)
    other = " ".join(f"o{i}" for i in range(80))
    before = spark.createDataFrame([(1, text(lines)), (2, text(edited)), (3, other), (4, other + " x " + text(lines[:2])), (9, None)], "doc_id long, text string")
    docs = spark.createDataFrame([(2, text(edited[::4]), 7), (1, text(lines), 7), (3, other, 7), (4, "x", 7), (None, "x", 7), (9, None, 7)], "doc_id long, text string, h int")
    got = order_minhash.kept(docs, before=before)
    assert got.columns == docs.columns and sorted((r["doc_id"] or 0) for r in got.collect()) == [1, 3, 4, 9]
    assert sorted((r["doc_id"] or 0) for r in order_minhash.kept(docs).collect()) == [1, 2, 3, 4, 9]


def test_stages_start_with_small_heaps(spark, monkeypatch):
    """rested() collects garbage in tasks, so on executors, and not only on the driver; each stage begins with it."""
    from interplay.llm import common

    def collections() -> int:
        beans = spark.sparkContext._jvm.java.lang.management.ManagementFactory.getGarbageCollectorMXBeans()
        return sum(b.getCollectionCount() for b in beans)

    monkeypatch.setattr(common, "tidied", lambda spark: None)  # leaves the tasks' part
    before = collections()
    common.rested(spark)
    assert collections() > before
    calls = []
    monkeypatch.setattr(corpus_pipeline, "rested", calls.append)
    docs = spark.read.parquet(f"{SF}/documents.parquet").limit(0)
    for _, stage in corpus_pipeline.STAGES:
        stage(spark, docs, SF)
    assert len(calls) == len(corpus_pipeline.STAGES)


def test_driver_gives_back_what_its_jvm_freed(spark, monkeypatch):
    """tidied() ends with a trim of the memory outside of the heap, which the JVM reports."""
    from interplay.llm import common

    assert "Trim native heap" in common.jvm_trimmed(spark)
    calls = []
    monkeypatch.setattr(common, "jvm_trimmed", calls.append)
    common.tidied(spark)
    assert calls == [spark]


def test_registry():
    numbers = sorted(int(n[2:].split("_")[0]) for n in entries.queries())
    assert numbers == list(range(1, 11))
