"""The pipeline's stages: columns, whole rows, and decisions that take effect."""

import pytest

from conftest import SF


@pytest.fixture(scope="module")
def stages(spark, tmp_path_factory):
    import corpus_pipeline

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    base, kept = tmp_path_factory.mktemp("stages"), [("documents", docs)]
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        stage(spark, kept[-1][1], SF).write.parquet(f"{base}/{k}")
        kept.append((name, spark.read.parquet(f"{base}/{k}")))
    return kept


def test_stages(spark, stages):
    docs = stages[0][1]
    for _, df in stages[1:-1]:
        assert df.columns == docs.columns and df.dtypes == docs.dtypes
    counts = [df.count() for _, df in stages]
    assert counts[0] > counts[1] == counts[2] > counts[3] == counts[4]
    ids = [{r.doc_id for r in df.select("doc_id").collect()} for _, df in stages]
    assert all(b <= a for a, b in zip(ids, ids[1:])) and ids[5] == ids[4]
    labels = {r.doc_id: r.quality for r in spark.read.parquet(f"{SF}/labels.parquet").collect()}
    good = [i for i in ids[0] if labels.get(i) == 1]
    assert sum(i in ids[1] for i in good) >= 0.9 * len(good)


def test_texts_of_kept_documents_are_packed_whole(stages):
    pieces = stages[-1][1].groupBy("doc_id", "doc_tokens").sum("length").collect()
    assert all(r["sum(length)"] == r.doc_tokens for r in pieces)


@pytest.fixture(scope="module")
def odd(spark):
    """Rows without or with repeated identifiers, repeated rows, null and empty texts, and clashing names."""
    from pyspark.sql import functions as F

    long = " ".join(f"word{k % 37} and thing{k}" for k in range(90))
    rows = [(None, long, "en", "a"), (None, long, "en", "a"), (None, "other " + long, None, None), (1, long, "en", "a"), (1, "", "en", "b"), (2, None, None, None)]
    rows += [(3, "  \n ", "en", "b"), (4, "short text", "en", "a"), (4, "short text", "en", "a"), (5, "\n".join([long] * 3), "en", "c")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string").withColumn("n_chars", F.length("text").cast("long"))
    names = ("_id", "_key", "_row", "_pos", "_n", "id", "node", "root", "tile", "place", "size", "k1", "_k1", "src", "row")
    return docs.withColumns({x: F.lit(None).cast("string") for x in names}).repartition(3)


def test_stages_on_odd_rows(spark, odd, tmp_path):
    import corpus_pipeline

    docs = odd
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        stage(spark, docs, SF).write.parquet(f"{tmp_path}/{k}")
        before, docs = docs, spark.read.parquet(f"{tmp_path}/{k}")
        if k < 4:
            assert docs.dtypes == odd.dtypes and docs.count() <= before.count()
    assert docs.groupBy("doc_id").sum("length").count() >= 1


def test_each_stage_keeps_rows_apart(spark, odd):
    from structmine.llm import line_dedup, simhash, source_mixing

    assert line_dedup.drop_repeated_lines(odd).count() == odd.count() == source_mixing.in_mixed_order(odd).count()
    kept = simhash.near_dedup(odd).select("doc_id", "text").collect()
    texts = [r.text for r in kept]
    assert sum(t == "short text" for t in texts) == 1 and sum(bool(t) and t.startswith("word0") and "\n" not in t for t in texts) == 1


def test_stages_on_an_empty_table(spark, odd, tmp_path):
    import corpus_pipeline

    docs = odd.filter("doc_id > 99")
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        stage(spark, docs, SF).write.parquet(f"{tmp_path}/{k}")
        docs = spark.read.parquet(f"{tmp_path}/{k}")
        assert docs.count() == 0


def test_sequences_follow_the_mixed_order(spark, tmp_path, monkeypatch):
    """Packing keeps the order of mixing from stretch to stretch, whatever the files' sizes."""
    import corpus_pipeline
    from structmine.llm import packing, source_mixing

    monkeypatch.setattr(packing, "STRETCH", 16, raising=False)
    rows = [(i, f"alpha beta number{i} " * (40 - i // 4) if i % 2 else f"zebra yellow item{i} " * (i % 7 + 1), "en", "ab"[i % 2], 9) for i in range(120)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    corpus_pipeline.mix(spark, docs, SF).write.parquet(f"{tmp_path}/mixed")
    places = {r.doc_id: r.mix_pos for r in source_mixing.mix_sources(docs).collect()}
    pieces = corpus_pipeline.pack(spark, spark.read.parquet(f"{tmp_path}/mixed"), SF).filter("start = 0").collect()
    packed = [places[r.doc_id] for r in sorted(pieces, key=lambda r: (r.sequence_id, r.offset))]
    assert len(packed) == 120 and [p // 16 for p in packed] == [p // 16 for p in range(120)]
    assert packed != list(range(120))
