"""The pipeline's stages: each against its operator, all of them in a row, on small tables."""

import corpus_pipeline
import pytest

from gridsubset.llm import jaccard_tree, secret_scan, spaced_seeds, toxicity
from gridsubset.tables import table


@pytest.fixture(scope="module")
def folder():
    return "/root/testdata/sf0.01"


def test_stages_take_effect(spark, folder, tmp_path):
    docs = table(spark, folder, "documents")
    kept = {}
    for name, stage in corpus_pipeline.STAGES:
        before = docs
        stage(spark, docs, folder).write.parquet(str(tmp_path / name))
        docs = spark.read.parquet(str(tmp_path / name))
        kept[name] = docs
        if name != "packing":
            assert docs.columns == before.columns
        if name == "toxicity":
            gone = {r.doc_id for r in toxicity.score(before, table(spark, folder, "labels")).where("predicted = 1").collect()}
            assert {r.doc_id for r in before.collect()} - {r.doc_id for r in docs.collect()} == gone and gone
        if name == "near_copies":
            assert jaccard_tree.join(docs).where("doc_id <> component_id").count() == 0
            assert docs.count() == jaccard_tree.join(before).select("component_id").distinct().count()
        if name == "decontamination":
            assert spaced_seeds.contaminated(docs, table(spark, folder, "benchmark")).count() == 0 and docs.count() < before.count()
        if name == "secrets":
            assert docs.count() == before.count()
            left = secret_scan.scan(docs).selectExpr("sum(size(base)) n").first().n
            assert not left
    assert {r.doc_id for r in kept["packing"].select("doc_id").collect()} == {r.doc_id for r in kept["secrets"].select("doc_id").collect()}


def test_run_gives_the_last_stage(spark):
    out = corpus_pipeline.run(spark, "/root/testdata/sf0.001")
    assert out.columns == ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"] and out.count() > 0


@pytest.fixture(scope="module")
def awkward(spark, tmp_path_factory):
    """Tables with nulls, empty and repeated rows, a long text and columns whose names the stages use themselves."""
    here = str(tmp_path_factory.mktemp("awkward"))
    src = "/root/testdata/sf0.001"
    plain = spark.read.parquet(f"{src}/documents.parquet").limit(60)
    item = "one two three four five six seven eight nine ten eleven twelve thirteen fourteen fifteen"
    odd = [(None, None, None, None, None), (900, "", "en", "s", 0), (901, " \n ", "en", "s", 3), (902, "same words here again " * 30, "en", "s", 1), (902, "same words here again " * 30, "en", "s", 1), (903, "same words here again " * 30, None, "s", 1),
           (None, "a text without an id", "en", None, 5), (904, f"before {item} after " + "words " * 20, "en", "s", 9), (905, "long " + " ".join(f"w{i}" for i in range(200_000)), "en", "s", 9), (906, 'token = "abcdefgh12345678"', "en", "s", 9)]
    docs = plain.unionByName(spark.createDataFrame(odd, plain.schema)).selectExpr("*", "'x' as w", "1L as g", "'y' as item", "2 as kept", "'z' as `odd.name`")
    docs.write.parquet(f"{here}/documents.parquet")
    spark.read.parquet(f"{src}/labels.parquet").unionByName(spark.createDataFrame([(None, 1, 1), (900, None, None), (900, 0, 0)], "doc_id long, quality int, toxic int")).write.parquet(f"{here}/labels.parquet")
    spark.createDataFrame([(0, item), (0, item), (1, None), (None, "")], "item_id long, text string").write.parquet(f"{here}/benchmark.parquet")
    return here


def test_awkward_rows_pass_every_stage(spark, awkward):
    docs = table(spark, awkward, "documents")
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, awkward)
        assert out.columns == docs.columns, name
        assert {r.doc_id for r in out.select("doc_id").collect()} <= {r.doc_id for r in docs.select("doc_id").collect()}, name
        docs = spark.createDataFrame(out.collect(), docs.schema)
    left = {r.doc_id: r.text for r in docs.select("doc_id", "text").collect()}
    assert 904 not in left and 903 not in left and {900, 901, 902, 905} <= left.keys() and left[906] == 'token = "abcdefgh12345678"'.replace('token = "abcdefgh12345678', "[SECRET]")
    out = corpus_pipeline.run(spark, awkward)
    assert out.groupBy("sequence_id").agg({"length": "sum"}).where("`sum(length)` > 1024").count() == 0
    assert {r.doc_id for r in out.select("doc_id").collect()} == left.keys()


def test_empty_tables_pass_every_stage(spark, awkward, tmp_path):
    for name in ("documents", "labels", "benchmark"):
        table(spark, awkward, name).limit(0).write.parquet(f"{tmp_path}/{name}.parquet")
    out = corpus_pipeline.run(spark, str(tmp_path))
    assert out.columns == ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"] and out.count() == 0


def test_a_stopped_run_goes_on(spark, monkeypatch, tmp_path):
    """A rerun in the same folder does not repeat finished stages."""
    sf, folder, done = "/root/testdata/sf0.001", str(tmp_path / "kept"), []

    def wrapped(name, stage, fails):
        def run(spark, docs, sf_dir):
            done.append(name)
            if fails:
                raise RuntimeError(name)
            return stage(spark, docs, sf_dir)

        return name, run

    stages = corpus_pipeline.STAGES
    monkeypatch.setattr(corpus_pipeline, "STAGES", [wrapped(n, f, n == "secrets") for n, f in stages])
    with pytest.raises(RuntimeError):
        corpus_pipeline.run(spark, sf, folder)
    monkeypatch.setattr(corpus_pipeline, "STAGES", [wrapped(n, f, False) for n, f in stages])
    first = corpus_pipeline.run(spark, sf, folder).count()
    assert done == ["toxicity", "near_copies", "decontamination", "secrets", "secrets", "packing"]
    assert first == corpus_pipeline.run(spark, sf).count()
