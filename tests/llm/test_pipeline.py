"""The pipeline's stages, one after another, against brute force."""

import time

import corpus_pipeline
from conftest import TINY
from pyspark.sql import functions as F
from test_corpus import brute_base, brute_components, brute_hits

from protoclust.llm import mixing
from protoclust.llm.common import RELEASE, cut


def test_stages(spark, tmp_path):
    docs = start = spark.read.parquet(f"{TINY}/documents.parquet")
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{TINY}/benchmark.parquet").collect()]
    results = []
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        stage(spark, docs, TINY).write.parquet(f"{tmp_path}/{k}")
        docs = spark.read.parquet(f"{tmp_path}/{k}")
        results.append([tuple(r) for r in docs.select("doc_id", "text").collect()])
        if k < 4:
            assert docs.columns == start.columns
    first, one, clean, secret, mixed = results
    assert len(first) == start.count()
    want = brute_components(first, 5, 80)
    assert sorted(i for i, _ in one) == sorted(i for i, (_, c) in want.items() if i == c)
    bad = {r[0] for r in brute_hits(one, items) if r[-1]}
    assert bad and sorted(i for i, _ in clean) == sorted(i for i, _ in one if i not in bad)
    texts = dict(clean)
    assert len(secret) == len(clean) and all(not brute_base(t) for _, t in secret)
    assert all(t == texts[i] for i, t in secret if not brute_base(texts[i]))
    assert {i for i, _ in mixed} <= {i for i, _ in secret}
    rows = mixing._sized(spark.read.parquet(f"{tmp_path}/3"), "doc_id", "text", "source").select("_mix_id", "_mix_source", "_mix_size")
    decided = mixing.decide(rows, mixing.plan(rows)).agg(F.sum("_mix_copies")).first()[0]
    assert len(mixed) == decided


def test_run(spark):
    assert corpus_pipeline.run(spark, TINY).count() > 0 and len(corpus_pipeline.STAGES) == 5


def test_files_of_dead_shuffles_are_deleted(spark):
    """Rounds that each cut their plan don't pile up the shuffles of the rounds before."""
    disk = spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager()

    def shuffles():
        files = disk.getAllFiles()
        names = [files.apply(i).getName() for i in range(files.size())]
        return {int(n.split("_")[1]) for n in names if n.startswith("shuffle_")}

    old = max(shuffles(), default=-1)
    for i in range(12):
        cut(spark.range(1000).groupBy((F.col("id") % 100 + i).alias("k")).count())
    for _ in range(100):
        if (left := len([n for n in shuffles() if n > old])) <= RELEASE:
            break
        time.sleep(0.1)
    assert left <= RELEASE
