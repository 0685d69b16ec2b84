import random
import time

import pytest

import corpus_pipeline as pipeline
from focalrules.llm import decontaminate, order_minhash

SF = "/root/testdata/sf0.001"


def test_stages(spark, tmp_path):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    bench = spark.read.parquet(f"{SF}/benchmark.parquet")
    seen = {}
    for name, stage in pipeline.STAGES:
        stage(spark, docs, SF).write.parquet(f"{tmp_path}/{name}")
        docs = seen[name] = spark.read.parquet(f"{tmp_path}/{name}")
        assert name == "sharding" or docs.columns == pipeline.COLUMNS
    found = order_minhash.near_duplicates(seen["near_dedup"])
    assert found.filter("class_size > 1").count() == 0 < seen["near_dedup"].count() <= seen["quality"].count()
    assert decontaminate.find_leaks(seen["decontamination"], bench).count() == 0
    kept, mixed = seen["decontamination"], seen["mixing"]
    assert mixed.join(kept, "doc_id", "left_anti").count() == 0 and mixed.groupBy("doc_id").count().filter("count > 2").count() == 0
    assert seen["sharding"].count() == mixed.count() and seen["sharding"].select("shard", "slot").distinct().count() == mixed.count()


def test_one_of_each_in_a_crowd(spark):
    """Pairs that only crowded buckets hold (29 of 148 words apart, 30 from all others) leave one document each."""
    passage, texts = " ".join(f"p{i}" for i in range(118)), []
    for t in range(60):
        own, other = ([f"{side}{t}x{i}" for i in range(30)] for side in "vw")
        other[t % 30] = own[t % 30]
        texts += [" ".join([passage, *own]), " ".join([passage, *other])]
    docs = spark.createDataFrame([(i, x, "en", "web", len(x)) for i, x in enumerate(texts)], "doc_id long, text string, lang string, source string, n_chars long")
    assert sorted(r.doc_id for r in pipeline.one_of_each(spark, docs, SF).collect()) == list(range(0, 120, 2))


@pytest.mark.parametrize("words, edits, more", [(40, 7, 1), (41, 8, 0), (60, 12, 0), (200, 40, 0)])
def test_one_of_each_with_scattered_edits(spark, words, edits, more):
    """Pairs at the limit (0.8): no number of words from which on, or across which, partners are mostly found by runs of words alone."""
    rng, texts = random.Random(words), []
    for t in range(300):
        a = [f"t{t}x{i}" for i in range(words)]
        b = list(a)
        for at in rng.sample(range(len(b)), edits):
            b[at] += "e"
        for i in range(more):
            b.insert(rng.randrange(len(b)), f"m{t}x{i}")
        assert order_minhash.similarity(a, b) > 0
        texts += [" ".join(a), " ".join(b)]
    docs = spark.createDataFrame([(i, x, "en", "web", len(x)) for i, x in enumerate(texts)], "doc_id long, text string, lang string, source string, n_chars long")
    kept = {r.doc_id for r in pipeline.one_of_each(spark, docs, SF).collect()}
    print(f"{words} words, {edits} edits, {more} more: {len(kept) - 300} of 300 pairs kept twice")
    assert set(range(0, 600, 2)) <= kept and len(kept) <= 306


def test_one_of_each_leaves_no_shuffle_files(spark):
    """Shuffle files of steps that are written go at once, not when the driver collects its garbage; what the session says of them stays."""
    files = spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager()
    left = lambda: {name for x in str(files.getAllFiles().mkString("\n")).splitlines() if (name := x.rpartition("/")[2]).startswith("shuffle_")}
    docs = spark.read.parquet(f"{SF}/documents.parquet").select(*pipeline.COLUMNS)
    before, said = left(), spark.conf.get(order_minhash._DROP, None)
    kept = pipeline.one_of_each(spark, docs, SF)
    for _ in range(50):  # they are removed in the background
        if not left() - before:
            break
        time.sleep(0.2)
    print(f"{len(left() - before)} shuffle files left")
    assert not left() - before and spark.conf.get(order_minhash._DROP, None) == said
    rows = kept.count()
    assert 0 < rows < docs.count() and kept.count() == rows  # the same rows again, from what is in the checkpoints
