"""The pipeline's stages one by one against plain versions, and its queries against SQL."""

from __future__ import annotations

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from heatsplit.llm import queries, toxicity
from tests.llm.test_operators import brute_components, brute_hits
from tests.oracle import connect, differ


@pytest.mark.parametrize("name", sorted(queries.oracle_sql()))
def test_against_sql(spark, sf, name):
    assert differ(queries.queries()[name](spark, sf).toPandas(), connect(sf).execute(queries.oracle_sql()[name]).df()) == ""


def test_stages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns = docs.columns
    by = dict(corpus_pipeline.STAGES)

    kept = by["toxicity"](spark, docs, sf)
    assert kept.columns == columns
    scores = toxicity.toxicity(docs, spark.read.parquet(f"{sf}/labels.parquet"))
    assert sorted(r["doc_id"] for r in kept.collect()) == sorted(r["doc_id"] for r in scores.where("predicted = 0").collect())

    one = by["near_duplicates"](spark, docs, sf)
    want = brute_components([(r["doc_id"], r["text"]) for r in docs.collect()], 5, 80)
    assert one.columns == columns and sorted(r["doc_id"] for r in one.collect()) == sorted(i for i, (_, c) in want.items() if i == c)

    clean = by["decontamination"](spark, docs, sf)
    items = [(str(r["item_id"]), r["text"]) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    fine = []
    for r in docs.collect():
        n, hit, _ = brute_hits(r["text"], items, 13)
        if not (hit and 20 * hit >= n):
            fine.append(r["doc_id"])
    assert clean.columns == columns and sorted(r["doc_id"] for r in clean.collect()) == sorted(fine)

    masked = by["secret_scan"](spark, docs, sf)
    assert masked.columns == columns and masked.count() == docs.count()
    changed = masked.join(docs.select("doc_id", F.col("text").alias("t")), "doc_id").where("text <> t")
    assert changed.where("NOT text LIKE '%<secret>%'").count() == 0

    coded = by["pieces"](spark, docs, sf)
    assert coded.where("round_trip").count() == docs.count() and "token_ids" in coded.columns


def test_no_benchmark_span_stays(spark, sf):
    item = max((r["text"] for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()), key=lambda t: len(t or ""))
    text = "keep " * 30 * len(item.split()) + item + " end"
    docs = spark.createDataFrame([(1, text)], "doc_id long, text string")
    out = dict(corpus_pipeline.STAGES)["decontamination"](spark, docs, sf).collect()
    assert len(out) == 1 and brute_hits(text, [("x", item)], 13)[1] and not brute_hits(out[0]["text"], [("x", item)], 13)[1]
    assert out[0]["text"].startswith("keep keep ") and out[0]["text"].endswith("end")


def test_whole_run(spark, sf):
    out = corpus_pipeline.run(spark, sf)
    assert 0 < out.count() < spark.read.parquet(f"{sf}/documents.parquet").count()
    assert out.where("NOT round_trip").count() == 0


CLASHING = "doc_id long, text string, lang string, source string, n_chars long, high long, starts string, spans string, score double, `near duplicate` int, rep int"


def test_stages_on_nulls_repeats_and_clashing_columns(spark, sf):
    """Every stage: rows of null ids and repeated rows, empty and very long texts, and columns of the names that stages use."""
    long, plain = " ".join(f"word{i % 977}" for i in range(30_000)), " ".join(f"k{i}" for i in range(4000))
    item = max((r["text"] for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()), key=lambda t: len(t or ""))
    texts = [(1, "some clean words of a short text"), (1, "some clean words of a short text"), (2, None), (None, ""), (None, "a text without an id"), (3, long), (4, plain + " " + item), (5, item), (6, "token = Abcdefgh12345678"), (7, "  ")]
    docs = spark.createDataFrame([(i, t, None, "s", None, 1, "x", "y", 0.5, 3, 4) for i, t in texts], CLASHING)
    columns = docs.columns
    by = dict(corpus_pipeline.STAGES)
    seen = docs
    for name in ("toxicity", "near_duplicates", "decontamination", "secret_scan"):
        seen = by[name](spark, seen, sf)
        assert seen.columns == columns, name
        seen = spark.createDataFrame(seen.collect(), seen.schema)
        left = sorted((str(r["doc_id"]), r["text"] or "") for r in seen.collect())
        if name == "toxicity":
            assert len(left) == len(texts)  # none of these is toxic
        elif name == "near_duplicates":
            assert len(left) == len(texts) - 1 and [x[0] for x in left].count("1") == 1
        elif name == "decontamination":
            assert "5" not in [x[0] for x in left] and next(t for i, t in left if i == "4").startswith(plain + " ") and len(next(t for i, t in left if i == "4")) < len(plain) + 30
        else:
            assert ("6", "<secret>") in left and all(r["high"] == 1 and r["starts"] == "x" and r["score"] == 0.5 for r in seen.collect())
    coded = by["pieces"](spark, seen, sf)
    assert coded.where("round_trip").count() == len(left) and set(columns) - {"text"} <= set(coded.columns)


def test_stages_on_an_empty_table(spark, sf):
    none = spark.createDataFrame([], CLASHING)
    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, none, sf).count() == 0, name
