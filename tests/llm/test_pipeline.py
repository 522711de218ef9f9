"""The pipeline's stages on a small corpus with planted cases."""

from __future__ import annotations

import random

import corpus_pipeline

RNG = random.Random(21)
LETTERS = {"en": "etaoinshr", "de": "äöüßcnrhk"}


def text(lang: str, n: int) -> str:
    return " ".join("".join(RNG.choice(LETTERS[lang]) for _ in range(RNG.randint(2, 7))) for _ in range(n))


def test_planted_cases(spark, tmp_path):
    items = [(k, f"{text('en', 12)}. {text('en', 6)}.") for k in range(5)]
    spark.createDataFrame(items, "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    rows = []
    for k in range(60):
        lang = "en" if k % 2 else "de"
        rows.append((k, f"{text(lang, 40)}\nsubscribe now\n{text(lang, 40)}", lang, f"s{k % 12}", 0))
    copy = rows[1][1].split()
    copy[5] = "changed"
    rows += [(100, rows[1][1], "en", "s3", 0), (101, rows[1][1].replace(rows[1][1].split()[3], "other", 1), "en", "s4", 0)]
    rows += [(102, f"{text('en', 30)} {items[2][1]} {text('en', 30)}", "en", "s1", 0)]
    rows += [(103, "12345 67890 !!", "en", "s1", 0), (104, None, "en", "s1", 0), (105, "", None, None, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    kept = {}
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, str(tmp_path))
        if name != "packing":
            assert out.columns == corpus_pipeline.COLUMNS
        path = str(tmp_path / f"out-{name}")
        out.write.parquet(path)
        docs = spark.read.parquet(path)
        kept[name] = {r.doc_id for r in docs.select("doc_id").distinct().collect()}
    clean = set(range(60))
    assert kept["language_id"] == clean | {100, 101, 102}
    lines = spark.read.parquet(str(tmp_path / "out-line_dedup"))
    assert kept["line_dedup"] == kept["language_id"]
    assert lines.where("text like '%subscribe now%'").count() == 0
    assert kept["ngram_jaccard"] == clean | {102}
    assert kept["decontamination"] == clean == kept["packing"]


def test_empty_corpus(spark, tmp_path):
    schema = "doc_id long, text string, lang string, source string, n_chars long"
    spark.createDataFrame([], schema).write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0
