import zlib

from pyspark.sql import functions as F

import corpus_pipeline
from partialgraph.llm import decontamination, mixing, near_dedup, quality
from tests.conftest import DATA
from tests.llm.test_near_dedup import brute


def test_stages_against_their_operators(spark):
    sf = f"{DATA}/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns, now = docs.columns, docs
    kept = {}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        now = spark.createDataFrame(stage(spark, now, sf).toPandas(), docs.schema)
        assert now.columns == columns
        kept[name] = {r.doc_id: r.text for r in now.collect()}
    labels, items = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("labels", "benchmark"))
    good = {r.doc_id for r in quality.classify(docs, labels).where("predicted = 1").collect()}
    assert set(kept["quality"]) == good
    groups = brute(sorted(kept["quality"].items()), 5, 80)
    assert set(kept["near_dedup"]) == {d for d, (_, c) in groups.items() if c == d}
    texts = dict(items.select("item_id", "text").collect())
    leaked = {d for d, t in kept["near_dedup"].items() if any(x in t for x in texts.values())}
    assert not leaked & set(kept["decontamination"])
    frame = spark.createDataFrame(list(kept["near_dedup"].items()), "doc_id long, text string")
    found = {r.doc_id for r in decontamination.contaminated(frame, items).collect()}
    assert set(kept["decontamination"]) == set(kept["near_dedup"]) - found
    assert set(kept["mixing"]) <= set(kept["decontamination"])
    assert mixing.PIPELINE.epochs == 1 and near_dedup.SYMBOLS % near_dedup.CHUNK == 0
    out = corpus_pipeline.run(spark, sf).toPandas()
    assert set(out.doc_id) == set(kept["mixing"])
    assert all(zlib.crc32(kept["mixing"][r.doc_id].encode()) == r.text_crc32 for r in out.itertuples())


def test_contaminated_rows_without_doc_id_leave_the_pipeline(spark, monkeypatch):
    items = spark.read.parquet(f"{DATA}/sf0.001/benchmark.parquet")
    item = items.orderBy("item_id").first().text
    docs = spark.createDataFrame([(None, item, 1), (None, "nothing of it", 2), (None, None, 3), (7, f"so {item} it is", 4), (7, "a clean text", 5)], "doc_id long, text string, n int")
    for most in (decontamination.MAX_ITEM_CHARS, 2000):  # in one slice, and in several
        monkeypatch.setattr(decontamination, "MAX_ITEM_CHARS", most)
        left = corpus_pipeline.decontaminated(spark, docs, f"{DATA}/sf0.001")
        assert left.columns == docs.columns and sorted(r.n for r in left.collect()) == [2, 3, 5]
    assert decontamination.keep_clean(docs.where("false"), items).count() == 0


def test_odd_tables(spark, tmp_path):
    """Nulls, repeats, long texts and clashing names go through every stage; empty tables give none."""
    docs, labels, items = (spark.read.parquet(f"{DATA}/sf0.001/{t}.parquet") for t in ("documents", "labels", "benchmark"))
    odd = [(None, None, None, None, 0), (9001, None, "en", "src1", 0), (9002, "", None, "src1", 0), (9003, "long words here " * 20_000, "en", None, 0), (1, "again, a row of its own.", "en", "src1", 0)]
    more = docs.union(spark.createDataFrame(odd, docs.schema)).withColumns({"tile": F.lit(1), "__gone": F.lit("x"), "bucket": F.lit(2), "rid": F.lit(3)})
    some = {"documents": more, "labels": labels, "benchmark": items}
    for name, tables in (("odd", some), ("empty", {k: v.where("false") for k, v in some.items()}), ("unlabelled", some | {"labels": labels.where("false")})):
        for t, frame in tables.items():
            frame.write.parquet(f"{tmp_path}/{name}/{t}.parquet")
    now = spark.read.parquet(f"{tmp_path}/odd/documents.parquet")
    for _, stage in corpus_pipeline.STAGES[:-1]:
        kept = stage(spark, now, f"{tmp_path}/odd")
        assert kept.columns == now.columns
        now = kept
    out = corpus_pipeline.STAGES[-1][1](spark, now, f"{tmp_path}/odd")
    ids = {r.doc_id for r in out.collect()}
    assert ids and ids <= {r.doc_id for r in more.collect()}
    assert corpus_pipeline.run(spark, f"{tmp_path}/empty").count() == 0
    assert corpus_pipeline.run(spark, f"{tmp_path}/unlabelled").count() == 0
