import ctypes
import re
from pathlib import Path

import corpus_pipeline
import pyarrow as pa
import pyarrow.parquet as pq
from conftest import SF
from coreforest.llm import op4_pii, op6_langid, tokens
from pyspark import SparkContext
from test_text_operators import brute_groups, check_packing


def test_stages(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    at, kept = docs, {}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        at = stage(spark, at, SF).cache()
        assert at.columns == docs.columns
        kept[name] = {r.doc_id: r for r in at.collect()}
    every = {r.doc_id: r for r in docs.collect()}
    assert set(kept["language_id"]) == {d for d, r in every.items() if any(c.isalpha() for c in r.text)}
    groups = brute_groups([(d, r.text) for d, r in kept["language_id"].items()], corpus_pipeline.SHINGLE)
    assert set(kept["minhash_near_dedup"]) == {d for d, (_, top) in groups.items() if d == top}
    items = [" ".join(re.findall(r"\w+", r.text.lower())) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    flat = {d: " ".join(re.findall(r"\w+", r.text.lower())) for d, r in kept["minhash_near_dedup"].items()}
    leaked = {d for d, t in flat.items() if any(f" {i} " in f" {t} " for i in items)}
    assert not leaked & set(kept["benchmark_decontamination"])
    gone = set(kept["minhash_near_dedup"]) - set(kept["benchmark_decontamination"])
    assert leaked <= gone and len(gone - leaked) <= 0.02 * len(flat)
    anchors = op4_pii.automaton()
    for d, r in kept["pii"].items():
        assert not [s for s in op4_pii.find(r.text, anchors) if s[0] in op4_pii.BASE]
        before = kept["benchmark_decontamination"][d].text
        assert r.text == op4_pii.redact(before, op4_pii.find(before, anchors)) and r.n_chars == len(r.text)
    packed = corpus_pipeline.STAGES[-1][1](spark, at, SF).collect()
    bins, least = check_packing(packed, {d: r.text for d, r in kept["pii"].items()})
    assert bins <= least + 2
    run = corpus_pipeline.run(spark, SF)
    assert sorted((r.doc_id, r.piece, r.ids_crc32) for r in run.collect()) == sorted((r.doc_id, r.piece, r.ids_crc32) for r in packed)


def test_odd_rows(spark):
    data = [(1, None, None, None, None), (2, "", "en", "s", 0), (3, "123 456", "en", "s", 7), (4, "Hello there world", "en", "s", 17), (4, "Hello there world", "en", "s", 17), (None, "Bonjour le monde", "fr", "s", 16)]
    docs = spark.createDataFrame(data, "doc_id long, text string, lang string, source string, n_chars long")
    at = docs
    for _, stage in corpus_pipeline.STAGES:
        at = stage(spark, at, SF).cache()
        at.count()
    assert sorted(r.doc_id or 0 for r in at.collect()) == [0, 4]
    at = docs.limit(0)
    for _, stage in corpus_pipeline.STAGES:
        at = stage(spark, at, SF)
    assert at.count() == 0


def test_every_distinct_text_is_kept(spark):
    """Null and shared doc_ids: what the stages before packing keep is every text that nothing resembles, once."""
    texts = ["Hello there world this is a first text", "Bonjour tout le monde et la ville", "Another wholly different English story", "Guten Tag die Welt ist schön", "One more tale of the old town hall"]
    rows = [(1, texts[0]), (2, texts[1]), (None, texts[0]), (None, texts[1]), (None, texts[2]), (None, texts[2]), (9, texts[3]), (9, texts[4]), (9, texts[4])]
    docs = spark.createDataFrame([(d, t, "en", "s", len(t)) for d, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    at = corpus_pipeline.near_duplicates(spark, docs, SF)
    want = [(1, texts[0]), (2, texts[1]), (None, texts[2]), (9, texts[3]), (9, texts[4])]
    assert at.columns == docs.columns and sorted(((r.doc_id, r.text) for r in at.collect()), key=str) == sorted(want, key=str)
    for _, stage in corpus_pipeline.STAGES[2:4]:
        at = stage(spark, at, SF)
    assert sorted(((r.doc_id, r.text) for r in at.collect()), key=str) == sorted(want, key=str)
    assert sorted(str(r.doc_id) for r in corpus_pipeline.packing(spark, at, SF).collect()) == ["1", "2", "9", "9", "None"]


def test_language_leaves_workers_lean(spark, monkeypatch):
    """A worker that runs a language task keeps neither the packing stage's encoder nor memory that the task has freed."""

    def held():
        return sum(int(x) for x in re.findall(r"\nPss_Anon:\s+(\d+)", Path("/proc/self/smaps_rollup").read_text())) / 1024

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    model, taken = op6_langid.train(docs), []
    monkeypatch.setattr(type(docs), "mapInArrow", lambda self, work, schema: taken.append(work) or self)
    op6_langid.with_language(docs, model)
    table = pq.read_table("/root/testdata/sf0.01/documents.parquet", columns=["doc_id", "text"])
    tokens.encoder().encode(pa.array(["Hello there world"]))
    assert sum(b.num_rows for b in taken[0](iter(table.to_batches()))) == table.num_rows
    assert not tokens._ENCODERS
    at_end = held()
    pa.default_memory_pool().release_unused()
    ctypes.CDLL(None).malloc_trim(0)
    assert at_end - held() < 16


def test_training_starts_no_workers_of_its_own(spark, monkeypatch):
    """Rows of Python, dealt out as an RDD, run in Python workers other than those of the DataFrame functions."""
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    monkeypatch.setattr(SparkContext, "parallelize", lambda *a, **b: (_ for _ in ()).throw(AssertionError("an RDD of Python rows")))
    assert op6_langid.train(docs).classes == sorted({r.lang for r in docs.select("lang").distinct().collect() if r.lang})
