"""The pipeline's stages on a small table: each takes effect on what the one before kept."""

import pytest

corpus_pipeline = pytest.importorskip("corpus_pipeline")


def test_pipeline(spark):
    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns, counts = docs.columns, [docs.count()]
    from switchscan.llm.storage import materialize

    for name, stage in corpus_pipeline.STAGES:
        out = materialize(stage(spark, docs, sf), "test-stage")
        counts.append(out.count())
        if name != "sharding":
            assert out.columns == columns
            docs = out
    assert counts[0] >= counts[1] > counts[2] >= counts[3] and counts[4] == counts[5]
    assert docs.count() > 0
    shards = out.groupBy("shard").count().collect()
    assert {r.shard for r in shards} <= set(range(40))


def test_run_keeps_one_stage_on_disk(spark, monkeypatch):
    from switchscan.llm import storage

    made, gone = [], []

    def kept(df, name):
        made.append(storage.materialize(df, name))
        return made[-1]

    monkeypatch.setattr(corpus_pipeline, "materialize", kept)
    monkeypatch.setattr(corpus_pipeline, "release", lambda df: (gone.append(df), storage.release(df)))
    out = corpus_pipeline.run(spark, "/root/testdata/sf0.001")
    stages = [df for df in made if "/stage-" in df._switchscan_path]
    assert len(stages) == 4 and gone == stages[:-1]
    assert out.count() == stages[-1].count()


def test_near_copies_with_repeated_and_null_ids(spark):
    a, b, c = (" ".join(f"{x}{i}" for i in range(60)) for x in "abc")
    rows = [(1, a), (1, a), (5, a + " more"), (None, b), (None, b), (5, c), (7, None), (7, None), (9, "")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    kept = [tuple(r) for r in corpus_pipeline.jaccard_join(spark, docs, "").collect()]
    assert sorted(kept, key=str) == sorted([(1, a), (None, b), (5, c), (7, None), (7, None), (9, "")], key=str)


def test_no_label_keeps_the_corpus(spark):
    rows = [(i, t, None) for i, t in enumerate(["some words", "été", "123 !!", "", None, "語"])]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    assert {r.doc_id for r in corpus_pipeline.language_id(spark, docs, "").collect()} == {0, 1, 5}


CLASHING = "row row_ row_key key group first gone gone_id gone_hash lang_pred score size cls whole below odds_of target taken copies source_size _s _c _id _hash _gone _row h r h_run r_run cuts shard slot law text_crc32 grown_shard doc_id_ n_words n_hit u v token comp unit side rep wid item".split()


def odd_documents(spark):
    """Clashing names with values of their own, nulls everywhere, empty and very long texts, ties, repeated rows, one id on two texts."""
    tongues = {"en": "the of and to in that with house water", "de": "der die und das nicht wasser haus", "fr": "le la les des avec maison eau"}
    import numpy as np

    rng = np.random.default_rng(1)
    line = lambda lang, n: " ".join(f"{rng.choice(tongues[lang].split())}" if k % 3 else "".join(rng.choice(list("abcdefgh"), 7)) for k in range(n))
    rows = [(i, line(lang, 60), lang, "hot" if i % 3 else None, None if i % 7 == 0 else i) for i, lang in enumerate(list(tongues) * 30)]
    long = line("en", 4000)
    rows += [((1 << 60) + 1, long, "en", "s", (1 << 60) + 3), (None, line("de", 50), "de", "s", 1), (None, None, None, None, None), (501, "", "en", "s", 0), (502, "123 !!", "en", "s", 0), (503, None, "de", "s", 0)]
    rows += [rows[4]] * 2 + [(5, line("en", 45), "en", "s", 5)]
    extra = [[f"{name}-{k}" for name in CLASHING] for k in range(len(rows))]
    schema = "doc_id long, text string, lang string, source string, n_chars long, " + ", ".join(f"`{c}` string" for c in CLASHING)
    return spark.createDataFrame([(*r, *e) for r, e in zip(rows, extra)], schema).repartition(3), rows


def test_stages_keep_every_column_and_odd_rows(spark, tmp_path):
    docs, rows = odd_documents(spark)
    bench = spark.createDataFrame([(1, " ".join(rows[6][1].split()[5:40])), (2, None)], "item_id long, text string")
    bench.write.parquet(str(tmp_path / "benchmark.parquet"))
    whole = {tuple(map(str, r)) for r in docs.collect()}
    from switchscan.llm.storage import materialize

    counts = []
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs2 = materialize(stage(spark, docs, str(tmp_path)), "test-odd")
        assert docs2.schema.names == docs.schema.names and [f.dataType for f in docs2.schema] == [f.dataType for f in docs.schema], name
        got = docs2.collect()
        assert {tuple(map(str, r)) for r in got} <= whole, name
        counts.append([r.doc_id for r in got])
        docs = docs2
    assert (1 << 60) + 1 in counts[1] and None in counts[1] and 6 in counts[1] and 6 not in counts[2]
    assert not {501, 502, 503} & set(counts[0])
    assert counts[0].count(4) == 3 and counts[1].count(4) == 1 and counts[1].count(5) == 2
    out = corpus_pipeline.STAGES[-1][1](spark, docs, str(tmp_path)).collect()
    assert sorted(str(r.doc_id) for r in out) == sorted(map(str, counts[-1]))
    assert all(r.size_.startswith("size-") and r.shard_.startswith("shard-") and r["size"] == len((r.text or "").encode()) + 16 and r.h.startswith("h-") for r in out)


def test_stages_on_an_empty_table(spark, tmp_path):
    docs, _ = odd_documents(spark)
    spark.createDataFrame([], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, docs.limit(0), str(tmp_path)).count() == 0, name
