"""The pipeline against its stages done plainly on planted documents."""

import random

import corpus_pipeline
from semisort_engine.llm import queries
from semisort_engine.llm.common import written


def test_planted_documents(spark, tmp_path, medium):
    docs = spark.read.parquet(f"{medium}/documents.parquet")
    given = {r.doc_id: r for r in docs.collect()}
    items = [r.text for r in spark.read.parquet(f"{medium}/benchmark.parquet").collect()]
    some = [r for r in given.values() if 1000 < len(r.text) < 4000 and len(set(r.text.split())) > 100][:12]
    rng, planted = random.Random(3), []
    for k, r in enumerate(some[:4]):
        planted.append((10_000 + k, r.text, r.lang, "planted", len(r.text)))
    for k, r in enumerate(some[4:8]):
        w = r.text.split(" ")
        w[rng.randrange(len(w))] = "changedword"
        planted.append((10_100 + k, " ".join(w), r.lang, "planted", len(r.text)))
    for k, r in enumerate(some[8:12]):
        w = [f"{x}{rng.randrange(9)}q" for x in r.text.split(" ")]
        planted.append((10_200 + k, " ".join([*w[:50], items[k], *w[50:]]), r.lang, "planted", 0))
    planted += [(10_300, "12 34 !!", "en", "planted", 8), (10_301, None, "en", "planted", 0)]
    folder = str(tmp_path / "t")
    docs.union(spark.createDataFrame(planted, docs.schema)).write.parquet(f"{folder}/documents.parquet")
    spark.read.parquet(f"{medium}/benchmark.parquet").write.parquet(f"{folder}/benchmark.parquet")
    out, kept = spark.read.parquet(f"{folder}/documents.parquet"), {}
    for name, stage in corpus_pipeline.STAGES:
        out = written(stage(spark, out, folder), name)
        kept[name] = {r.doc_id for r in out.select("doc_id").distinct().collect()}
    assert not kept["language"] & {10_300, 10_301}
    assert len(kept["language"]) >= 0.99 * len(given)
    assert not kept["near_copies"] & {*range(10_000, 10_004), *range(10_100, 10_104)}
    assert not kept["benchmark_leaks"] & set(range(10_200, 10_204))
    dirty = {i for i, r in given.items() if any(x in r.text for x in items)}
    assert not kept["benchmark_leaks"] & dirty
    assert kept["benchmark_leaks"] >= kept["near_copies"] - dirty - set(range(10_200, 10_204))
    assert kept["packing"] == kept["benchmark_leaks"]
    texts = [given[i].text for i in kept["near_copies"] if i in given]
    assert len(set(texts)) == len(texts)


def test_queries_are_registered():
    names = list(queries.queries())
    assert [n.split("_")[0] for n in names] == [f"op{i}" for i in range(1, 11)]
