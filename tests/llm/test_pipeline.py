"""The pipeline's stages on the smallest tables and on odd rows: what each keeps is what its operator says."""

from __future__ import annotations

import corpus_pipeline
import pytest
from pyspark.sql import functions as F

from graphsparse.llm import decontaminate, jaccard, lines, packing, quality

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="module")
def stages(spark, sf, tmp_path_factory):
    """Input and output of every stage, each output written and read again."""
    docs, out = spark.read.parquet(f"{sf}/documents.parquet"), {}
    for name, stage in corpus_pipeline.STAGES:
        path = str(tmp_path_factory.mktemp(name) / "rows")
        stage(spark, docs, sf).write.parquet(path)
        out[name] = docs, (docs := spark.read.parquet(path))
    return out


def ids(df):
    return sorted(r[0] for r in df.select("doc_id").collect())


def test_stages_keep_what_their_operators_say(spark, sf, stages):
    given, got = stages["quality_rules"]
    assert ids(got) == ids(quality.repetition(given).where("kept")) and got.columns == given.columns
    given, got = stages["line_dedup"]
    left = {r["doc_id"]: r for r in lines.line_report(given).collect()}
    now = {r["doc_id"]: r["sha"] for r in got.select("doc_id", F.sha2("text", 256).alias("sha")).collect()}
    assert now.items() <= {i: r["kept_sha256"] for i, r in left.items()}.items()
    assert all(r["n_removed"] for i, r in left.items() if i not in now) and got.columns == given.columns
    given, got = stages["near_duplicates"]
    assert ids(got) == ids(jaccard.similar_components(given).where("doc_id = component_id")) and got.columns == given.columns
    given, got = stages["benchmark_decontamination"]
    bench = spark.read.parquet(f"{sf}/benchmark.parquet")
    assert ids(got) == ids(decontaminate.with_overlaps(given, bench).where(F.size("items_") == 0)) and got.columns == given.columns
    given, got = stages["best_fit_packing"]
    columns = ["doc_id", "piece", "start", "length", "ids_crc32"]
    assert sorted(map(tuple, got.select(columns).collect())) == sorted(map(tuple, packing.cut_pieces(given).select(columns).collect()))


def test_odd_rows_go_through(spark, sf):
    """Null and empty texts, null ids and repeated rows; and an empty table."""
    text = " ".join(f"word{k} and{k % 7}" for k in range(40))
    rows = [(1, text, "en", "s", 9), (1, text, "en", "s", 9), (2, None, None, None, None), (None, "", "en", "s", 0), (3, text[::-1], "en", "s", 1)]
    for given, want in ((rows, [1, 3]), ([], [])):
        docs = spark.createDataFrame(given, SCHEMA)
        for _, stage in corpus_pipeline.STAGES:
            docs = spark.createDataFrame(stage(spark, docs, sf).collect(), stage(spark, docs, sf).schema)
        assert sorted({r["doc_id"] for r in docs.collect()}) == want


def test_run_names(spark):
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality_rules", "line_dedup", "near_duplicates", "benchmark_decontamination", "best_fit_packing"]
