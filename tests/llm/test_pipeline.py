"""The pipeline's stages one by one on a small table."""

import hashlib

from pyspark.sql import functions as F

import corpus_pipeline as P
from pagesections.llm import bpe, langid, quality, simhash
from pagesections.llm.common import written


def test_stages(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    labels = spark.read.parquet(f"{small}/labels.parquet")
    rows = docs.collect()
    s = quality.Scorer(*quality.fit(labels, docs))
    a = written(P.quality_stage(spark, docs, small))
    assert sorted(r.doc_id for r in a.collect()) == sorted(r.doc_id for r in rows if s.score(r.text) >= 0.5)
    z = langid.Sizer(langid.train(langid.training_rows(a)))
    b = written(P.language_stage(spark, a, small))
    judged = {r.doc_id: z.judge(r.text) for r in a.collect()}
    assert sorted(r.doc_id for r in b.collect()) == sorted(d for d, (x, _, m) in judged.items() if x != "und" and m >= langid.MIN_MARGIN)
    c = written(P.near_duplicate_stage(spark, b, small))
    comp = {r.doc_id: r.component_id for r in simhash.near_duplicates(b).collect()}
    assert sorted(r.doc_id for r in c.collect()) == sorted(set(comp.values()))
    d = written(P.mixing_stage(spark, c, small))
    assert a.columns == b.columns == c.columns == d.columns == docs.columns
    assert d.groupBy("doc_id").count().where("count > 2").count() == 0 and d.count() >= c.count()
    e = P.encoding_stage(spark, d, small)
    t = bpe.bpe()
    want = sorted((r.doc_id, hashlib.sha256(t.packed(r.text)).hexdigest()) for r in d.collect())
    assert sorted((r.doc_id, r.ids_sha256) for r in e.collect()) == want


def test_run_and_names(spark, small):
    assert [len(s) for s in P.STAGES] == [2] * 5 and P.ORACLE_SQL is None
    out = P.run(spark, small)
    assert out.count() > 0 and "decoded_sha256" in out.columns
    empty = spark.read.parquet(f"{small}/documents.parquet").limit(0)
    for _, stage in P.STAGES:
        empty = stage(spark, empty, small)
    assert empty.count() == 0


def test_stages_on_awkward_rows(spark, small):
    text = "Some plain words that stand for a document of the kind we keep, told at length and with care."
    texts = [(1, text), (1, text), (2, text + " and"), (None, text), (3, None), (4, ""), (5, "7 8 9"), (None, None), (6, text * 2000)]
    rows = [(i, t, "en", s, 1, "a", 2, "b") for (i, t), s in zip(texts, ["x", "x", None, "y", "x", "y", None, None, "x"])]
    docs = written(spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, `row.no` string, _row int, _file string"))
    for name, stage in P.STAGES[:4]:
        out = stage(spark, docs, small)
        assert out.columns == docs.columns, name
        out = written(out)
        assert {r.doc_id for r in out.collect()} <= {r.doc_id for r in docs.collect()}, name
    one = [r.doc_id for r in P.near_duplicate_stage(spark, docs, small).collect()]
    assert len(one) == len(set(one)) and {1, 3, 5, 6} <= set(one) <= {1, 2, 3, 5, 6}
    left = P.language_stage(spark, docs, small).collect()
    assert all(r.text and any(c.isalpha() for c in r.text) for r in left)
    assert P.encoding_stage(spark, docs, small).count() == docs.count()


def test_run_deletes_what_stages_wrote(spark, small):
    import os

    from pagesections.llm.common import shared_root

    root = shared_root(spark).removeprefix("file://")
    before = {x for x in os.listdir(root) if x.startswith("stage-")}
    P.run(spark, small).count()
    assert len({x for x in os.listdir(root) if x.startswith("stage-")} - before) == 1  # the last one's input


def test_warc_sql(spark, sf):
    import duckdb

    from pagesections.llm.queries import oracle_sql
    from pagesections.llm.warc import op10_warc

    duckdb.sql(f"create or replace view pages as select * from '{sf}/pages.parquet'")
    want = sorted(duckdb.sql(oracle_sql()["op10_warc"]).fetchall(), key=str)
    got = sorted((tuple(r) for r in op10_warc(spark, sf).collect()), key=str)
    assert got == want and F is not None
