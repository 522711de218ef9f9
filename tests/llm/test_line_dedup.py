"""The pipeline's stage cleans every document, also one that is mostly boilerplate."""

from __future__ import annotations

import random

import corpus_pipeline

RNG = random.Random(41)


def words(n: int) -> str:
    return " ".join("".join(RNG.choice("etaoinshr") for _ in range(RNG.randint(4, 8))) for _ in range(n))


def test_documents_of_mostly_spread_lines_are_cleaned(spark):
    licence, copied = words(30), f"{words(12)}\n{words(12)}"
    twin = f"a twin page\n{licence}"
    rows = [(k, f"{words(60)}\n{licence}", "en", f"s{k % 12}") for k in range(24)]
    rows += [(50, f"short page\n{licence}", "en", "s1"), (51, f"{licence}\nother page\n\n{licence}", "en", "s2"), (52, licence, "en", "s3"), (53, f" {licence}\n", "en", None)]
    rows += [(60, twin, "en", "s4"), (61, twin, "en", "s5")] + [(70 + k, copied, "en", f"s{k}") for k in range(9)]
    rows += [(90, f"twice\n{licence}", "en", "s6")] * 2 + [(91, None, "en", "s7"), (92, "", "en", "s8")]
    docs = spark.createDataFrame([(*r, len(r[1] or "")) for r in rows], "doc_id long, text string, lang string, source string, n_chars long")
    cleaned = corpus_pipeline.dedup_lines(spark, docs, "")
    assert cleaned.columns == corpus_pipeline.COLUMNS
    got = cleaned.collect()
    out = {r.doc_id: r.text for r in got}
    assert sorted(r.doc_id for r in got) == sorted(r[0] for r in rows)
    assert all(r.n_chars == (None if r.text is None else len(r.text)) for r in got)
    assert all(out[k] == rows[k][1].split("\n")[0] for k in range(24))
    assert out[50] == "short page" and out[51] == "other page\n"
    assert out[52] == "" and out[53] == ""  # nothing else in them, and no other document has the text
    assert out[60] == out[61] == "a twin page" and out[90] == "twice"
    assert all(out[70 + k] == copied for k in range(9))  # copies and nothing else: for near-duplicate removal
    assert out[91] is None and out[92] == ""


def test_cleaned_to_nothing_passes_the_later_stages(spark, tmp_path):
    spark.createDataFrame([(1, words(20))], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    docs = spark.createDataFrame([(1, "", "en", "a", 0), (2, words(40), "en", "b", 9)], "doc_id long, text string, lang string, source string, n_chars long")
    for _, stage in corpus_pipeline.STAGES[2:]:
        docs = stage(spark, docs, str(tmp_path))
    assert {r.doc_id for r in docs.collect()} == {1, 2}
