from __future__ import annotations

import hashlib
import random
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from claimjoin.llm import decontam, fixity, langid, line_dedup, packing, secrets, sharding, winnow
from claimjoin.llm.queries import vocabulary

RNG = random.Random(11)
EXTRA = "doc_id long, text string, lang string, source string, n_chars long, shard int"


def words(n, rng=RNG, letters="etaoinshr"):
    return " ".join("".join(rng.choice(letters) for _ in range(rng.randint(2, 7))) for _ in range(n))


def frame(spark, rows):
    """rows: (id, text, lang, source); two more columns have names that operators use themselves."""
    return spark.createDataFrame([(i, t, x, s, len(t or ""), 5) for i, t, x, s in rows], EXTRA)


ODD = [(100, None, None, None), (101, "", "en", "a"), (102, "x", "en", None), (103, "word " * 3000, "en", "a"), (104, "same text here", "en", "b"), (104, "same text here", "en", "b"), (None, "a row without id", "en", "c")]


# ------------------------------------------------------------------ decontamination


def test_leaks_are_the_documents_that_contain_an_item(spark):
    items = [(k, f"{words(14).capitalize()}. {words(6).capitalize()}.") for k in range(40)] + [(40, None), (41, "")]
    docs = []
    for k in range(60):
        text = words(RNG.randint(5, 400))
        if k % 4 == 0:
            cut = RNG.randint(0, len(text))
            text = text[:cut].rpartition(" ")[0] + " " + items[k % 40][1] + " " + words(RNG.randint(0, 300))
        docs.append((k, text, "en", "a"))
    found = decontam.leaks(frame(spark, docs + ODD), spark.createDataFrame(items, "item_id long, text string"))
    got = {(r.doc_id, r.item_id) for r in found.collect()}
    assert got == {(i, k) for i, t, _, _ in docs for k, x in items if x and x in t}


def test_retrieval_equals_exhaustive_scoring():
    items = [(k, words(RNG.randint(5, 30))) for k in range(90)]
    index = decontam.build_index(items)
    pairs = set()
    for q in range(30):
        for w in decontam.words(words(60) + " " + items[q][1]):
            if w in index.terms:
                pairs.add((q, index.terms[w]))
    queries, terms = (np.array(x) for x in zip(*sorted(pairs), strict=True))
    score = np.zeros((30, 90))
    for q, t in pairs:
        for e in range(index.post_at[t], index.post_at[t + 1]):
            score[q, index.post_item[e]] += index.post_impact[e]
    for threshold in (0.2, 0.5, 0.9):
        q, i, s = decontam.retrieve(index, queries, terms, threshold)
        assert {(a, b) for a, b in zip(q.tolist(), i.tolist(), strict=True)} == {(a, b) for a, b in np.argwhere(score >= threshold - 1e-9).tolist()}
        assert np.allclose(s, score[q, i])


# ------------------------------------------------------------------ language


def test_language_held_out_accuracy_and_rejection(spark):
    letters = {"aa": "etaoinshr", "bb": "äöüßcnrhk", "cc": "éèçaouxvl"}
    rows = [(k, words(40, letters=letters[x]), x, f"{x}.example.org") for k, x in enumerate(["aa", "bb", "cc"] * 60)]
    model = langid.train(frame(spark, rows[:90]))
    held = frame(spark, rows[90:] + [(900, "12345 ---", "aa", "h"), (901, None, None, None)])
    out = {r.doc_id: r for r in langid.identify(held, model, key=F.col("doc_id"), text=F.col("text"), host=F.col("source")).collect()}
    assert all(out[k].lang_pred == x and out[k].accepted for k, _, x, _ in rows[90:])
    assert not out[900].accepted and not out[901].accepted


def test_evidence_decides_a_text_that_says_nothing(spark):
    rows = [(k, words(40, letters="etaoin" if x == "aa" else "xyzqwv"), x, x) for k, x in enumerate(["aa", "bb"] * 40)]
    silent = [(500, "7", "aa", "aa"), (501, "7", "bb", "bb")]
    out = {r.doc_id: r.lang_pred for r in langid.identify_documents(frame(spark, rows + silent)).collect()}
    assert out[500] == "aa" and out[501] == "bb"


def test_language_of_empty_table(spark):
    assert langid.identify_documents(frame(spark, [])).collect() == []


# ------------------------------------------------------------------ packing


def test_pieces_are_those_of_the_tokenizer_and_bins_are_valid(spark):
    from tokenizers import Tokenizer

    rows = [(k, words(RNG.randint(0, 900)), "en", "a") for k in range(60)] + [(70, "It's a TEST_of don't  x²½ 12a_b--c naïve CAFÉ Σίσυφος <|endoftext|>\x1c!", "en", "a"), *ODD]
    capacity = 256
    out = packing.pack(packing.token_pieces(frame(spark, rows), vocabulary, capacity), capacity, part_items=40).collect()
    t = Tokenizer.from_file(vocabulary())
    expected = {}
    for i, text, _, _ in rows:
        all_ids = [*t.encode(text or "", add_special_tokens=False).ids, 1]
        for k, a in enumerate(range(0, len(all_ids), capacity)):
            part = all_ids[a : a + capacity]
            expected.setdefault((i, k, a, len(part), zlib.crc32(np.asarray(part, "<u4").tobytes())), []).append(1)
    got = {}
    bins = {}
    for r in out:
        got.setdefault((r.doc_id, r.piece, r.start, r.length, r.ids_crc32), []).append(1)
        bins.setdefault(r.sequence_id, []).append((r.offset, r.length))
    assert got == expected
    for parts in bins.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= capacity
    least = -(-sum(r.length for r in out) // capacity)
    assert len(bins) <= least * 1.1 + 2


def test_a_frequent_word_is_merged_once_however_many_rare_ones_pass(monkeypatch):
    monkeypatch.setattr(packing, "CACHE_ENTRIES", 50)
    enc = packing.Encoder(vocabulary())
    ids = enc.batch(["thereabouts"])[0]
    kept = enc.cache["thereabouts"]
    for k in range(20):
        rare = " ".join("".join(RNG.choices("abcdefgh", k=9)) for _ in range(40))
        assert enc.batch([f"{rare} thereabouts"])[0].endswith(ids)
    assert enc.cache["thereabouts"] is kept


def test_a_word_is_known_beside_any_marks_and_in_any_case():
    enc = packing.Encoder(vocabulary())
    enc.batch(["Word, word. (WORD) word"])
    assert set(enc.cache) == {"word", ",", ".", "(", ")"}


def test_ids_of_odd_texts_are_those_of_the_tokenizer():
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(vocabulary())
    pools = ["abXY' sStTrReEvVlLmMdD", "'’\"!.,-_()<|>", "0123 ²½٣Ⅷ", "\t\n\r\x0b\x0c\x85\xa0\u3000\u2028\u180e\ufeff", "\x00\x07\x0e\x1b\x7f\x80\x9f\x1c\x1f", "ÀÉñßÿŸłȺƆǅǰɏ×÷ſ", "ɐɔⱥΑΣςжİı中ひ한", "e\u0301\u0323\u1112\u1161\u11a8\u0345\u212a\u2126", "😀\u200d𐐀«»·º"]
    texts = ["", " ", "\u3000😀\x07", "\xa0\u200b<", "It's we'LL o'clock 'tis ''s"]
    texts += ["".join(RNG.choice(RNG.choice(some)) for _ in range(RNG.randint(0, 40))) for some in (RNG.sample(pools, RNG.randint(1, 4)) for _ in range(3000))]
    enc = packing.Encoder(vocabulary())
    expected = [np.asarray(t.encode(x, add_special_tokens=False).ids, "<u4").tobytes() for x in texts]
    assert enc.batch(texts) == expected
    assert [enc.batch([x])[0] for x in texts[:300]] == expected[:300]


def test_best_fit_decreasing_is_tight():
    rng = np.random.default_rng(3)
    lengths = rng.integers(1, 4096, 3000)
    bins, offsets, fills = packing.best_fit_decreasing(lengths, 4096)
    assert fills.max() <= 4096 and np.bincount(bins, lengths).astype(int).tolist() == fills.tolist()
    assert len(fills) <= 1.03 * lengths.sum() / 4096 + 1 or len(fills) <= (lengths > 2048).sum() * 1.05


# ------------------------------------------------------------------ fixity


def pages(spark, n):
    rows = [(k, f"http://h/{k}", words(RNG.randint(0, 60)) + "é") for k in range(n)]
    return spark.createDataFrame(rows, "page_id long, url string, html string")


@pytest.mark.parametrize("per_file", [64, 1024])
def test_audit_finds_exactly_the_changed_records(spark, per_file):
    archive = fixity.records(pages(spark, 600), per_file)
    bad = archive.where("page_id <> 33").withColumn("record", F.when(F.col("page_id").isin(0, 77, 599), F.concat("record", F.lit(b"!"))).otherwise(F.col("record")))
    got = {(r.page_id, r.fault) for r in fixity.audit(fixity.leaves(archive), fixity.leaves(bad), per_file).collect()}
    assert got == {(0, "corrupt"), (77, "corrupt"), (599, "corrupt"), (33, "missing")}


def test_intact_and_empty_replicas(spark):
    archive = fixity.records(spark.createDataFrame([(1, None, None), (None, "u", "x"), (1, None, None)], "page_id long, url string, html string"))
    assert fixity.audit(fixity.leaves(archive), fixity.leaves(archive)).collect() == []
    none = fixity.leaves(fixity.records(pages(spark, 0)))
    assert fixity.audit(none, none).collect() == []


def test_archive_round_trip(spark, tmp_path):
    p = pages(spark, 50)
    fixity.write_archive(fixity.records(p, 16), str(tmp_path / "w"))
    back = fixity.read_archive(spark.read.parquet(str(tmp_path / "w")))
    assert {tuple(r) for r in back.select("page_id", "url", "html").collect()} == {tuple(r) for r in p.collect()}
    key = ["file_no", "record_no", "page_id", "offset", "length"]
    assert {tuple(r) for r in back.select(*key).collect()} == {tuple(r) for r in fixity.records(p, 16).select(*key).collect()}


# ------------------------------------------------------------------ secrets


def test_forest_keeps_secrets_and_drops_lookalikes(spark):
    rng = random.Random(4)
    digits = lambda n, a="0123456789abcdef": "".join(rng.choice(a) for _ in range(n))
    rows, truth = [], {}
    for k in range(240):
        kind = k % 6
        piece = ["AKIA" + digits(16, "ABCDEFGHIJ0123456789"), "password=" + digits(18), f'token = "{digits(40)}"', digits(16, "0123456789"), "192.168." + digits(3, "123") + ".17", f"{words(1)}.33@mail7.example.com"][kind]
        rows.append((k, f"{words(8)} {piece} {words(5)}", "en", "a"))
        truth[k] = kind < 3
    out = secrets.scan(frame(spark, rows + ODD)).where("is_secret").select("doc_id").distinct().collect()
    assert {r.doc_id for r in out} == {k for k, v in truth.items() if v}


def test_no_findings(spark):
    assert secrets.scan(frame(spark, [(1, None, None, None), (2, "no digits here", "en", "a")])).collect() == []


# ------------------------------------------------------------------ shards


@pytest.mark.parametrize("hot", [0, 40, 400])
def test_shards_are_even_dense_and_keep_equal_texts(spark, hot):
    rows = [(k, words(RNG.randint(0, 200)), "en", "a") for k in range(600)] + [(1000 + k, "a hot text " * 20, "en", "a") for k in range(hot)]
    out = sharding.histogram_shards(frame(spark, rows), 4, tolerance=0.05).collect()
    text = {i: t for i, t, _, _ in rows}
    assert sorted(r.doc_id for r in out) == sorted(text)
    assert all(r.size == len(text[r.doc_id].encode()) + 1 and r.text_crc32 == zlib.crc32(text[r.doc_id].encode()) for r in out)
    by = {}
    for r in out:
        by.setdefault(r.shard, []).append(r)
    mean = sum(r.size for r in out) / 4
    for s in range(4):
        assert sorted(r.slot for r in by[s]) == list(range(len(by[s])))
        assert abs(sum(r.size for r in by[s]) - mean) < 0.1 * mean
    if 220 * hot < mean:
        assert len({r.shard for r in out if r.doc_id >= 1000}) <= 1


def test_shards_of_odd_rows(spark):
    out = sharding.shard_table(frame(spark, ODD)).collect()
    assert sorted(r.size for r in out) == sorted(len((t or "").encode()) + 1 for _, t, _, _ in ODD)
    assert sharding.shard_table(frame(spark, [])).collect() == []


# ------------------------------------------------------------------ winnowing


def picked(values: list[int]) -> list[int]:
    """Winnowing by the definition, on (hash, position) values in order."""
    out = []
    for i in range(max(1, len(values) - winnow.WINDOW + 1)):
        part = values[i : i + winnow.WINDOW]
        least = min(v >> 32 for v in part)
        out.append([v for v in part if v >> 32 == least][-1])
    return list(dict.fromkeys(out))


def test_winnowing_by_definition(spark):
    rows = [(k, words(n), "en", "a") for k, n in enumerate([0, 1, 3, 5, 6, 20, 21, 22, 90, 300])] + [(50, "be " * 80, "en", "a")]
    w, v = winnow.grams(F.col("text"))
    out = winnow.winnowed(frame(spark, rows).withColumn("_words", w).withColumn("values", v).drop("_words"), "text", "fp").select("values", "fp", "text").collect()
    for r in out:
        assert r.fp == picked(r["values"])
        n = len(r.text.split()) if r.text.strip() else 1
        assert len(r["values"]) >= max(1, n - winnow.GRAM + 1)


def test_shared_passage_has_a_common_fingerprint(spark):
    shared = words(winnow.GRAM + winnow.WINDOW - 1)
    rows = [(k, f"{words(RNG.randint(20, 60))} {shared} {words(RNG.randint(20, 60))}", "en", "a") for k in range(8)]
    sets = [{x.hash for x in r.fingerprint} for r in winnow.fingerprints(frame(spark, rows)).collect()]
    assert all(a & b for a in sets for b in sets)


def test_edits(spark):
    rows = [(k * 3, words(RNG.randint(1, 80)) + ("é" if k % 2 else ""), "en", "a") for k in range(25)] + [(90, None, None, None), (91, "", "en", "a")]
    out = {r.doc_id: r for r in winnow.compare_with_edits(frame(spark, rows)).collect()}
    order = sorted(rows)
    for (i, t, _, _), (_, nxt, _, _) in zip(order, order[1:] + order[:1], strict=True):
        t, nxt = t or "", nxt or ""
        half = len(t) // 2
        edited = t[: len(t) - half] + nxt[:half]
        assert out[i].n_chars == len(t)
        assert out[i].edited_sha256 == hashlib.sha256(edited.encode()).hexdigest()
        assert 0 <= out[i].near_edited <= 1 and 0 <= out[i].near_next <= 1


# ------------------------------------------------------------------ lines


def test_boilerplate_lines(spark):
    rows = [(k, f"{words(9)}\nbuy now\n{words(9)}", "en", f"s{k % 12}") for k in range(40)]
    rows += [(60 + k, f"{words(9)}\nfew sites\n{words(9)}", "en", f"s{k % 7}") for k in range(40)]
    rows += [(200, "buy now", "en", "s1"), (201, "buy now\n\nbuy now\n" + words(10), "en", "s2"), *ODD]
    out = {r.doc_id: r for r in line_dedup.remove_boilerplate(frame(spark, rows)).collect()}
    assert all(out[k].n_removed == 1 and "buy now" not in out[k].text for k in range(40))
    assert all(out[60 + k].n_removed == 0 for k in range(40))
    assert out[200].text == "" and out[200].n_removed == 1  # nothing else in it: empty
    assert out[201].n_removed == 2 and out[201].text == "\n" + rows[81][1].rpartition("\n")[2]
    assert out[100].text is None and out[100].n_lines == 0


# ------------------------------------------------------------------ rows of one id, hard inputs, held-out figures


def test_items_in_shards_have_the_same_scores(spark):
    items = [(k, f"{words(14).capitalize()}. {words(6).capitalize()}.") for k in range(60)]
    docs = [(k, words(60) + " " + items[k % 60][1] + " " + words(40)) for k in range(40)]
    docs += [(100 + k, words(30) + " " + items[k][1].rpartition(" ")[0] + " " + words(30)) for k in range(20)]
    d, t = spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    read = lambda **o: {(r.doc_id, r.item_id): round(r.score, 9) for r in decontam.leaks(d, t, **o).collect()}
    whole = read()
    assert len(whole) >= 50 and read(index_bytes=1500) == whole


def test_blocks_below_the_threshold_are_not_read():
    items = [(k, words(12)) for k in range(200)]
    index = decontam.build_index(items)
    index.post_impact = index.post_impact.copy()
    query = sorted({index.terms[w] for w in decontam.words(items[5][1])})
    own = 5 // decontam.BLOCK_ITEMS
    other = index.post_item // decontam.BLOCK_ITEMS != own
    index.post_impact[other] = np.nan  # reading any of them would spoil a score
    q, i, s = decontam.retrieve(index, np.zeros(len(query), np.int64), np.array(query), 0.9)
    assert i.tolist() == [5] and np.allclose(s, 1.0)


def test_decontaminated_keeps_the_other_text_of_an_id(spark):
    items = spark.createDataFrame([(1, "the question has some words here. and an answer follows it.")], "item_id long, text string")
    docs = frame(spark, [(1, "x the question has some words here. and an answer follows it. y", "en", "a"), (1, words(30), "en", "a"), *ODD])
    kept = decontam.decontaminated(docs, items)
    assert kept.columns == docs.columns and kept.count() == 1 + len(ODD)


def test_lines_of_one_id_with_two_texts(spark):
    rows = [(k, f"{words(9)}\nbuy now", "en", f"s{k}") for k in range(9)]
    rows += [(50, f"first\nbuy now\n{words(5)}", "en", "s1"), (50, "own line\nkept line", "en", "s2"), *ODD]
    out = line_dedup.remove_boilerplate(frame(spark, rows)).collect()
    texts = sorted(r.text for r in out if r.doc_id == 50)
    assert texts[1] == "own line\nkept line" and texts[0].startswith("first\n") and "buy now" not in texts[0]
    assert line_dedup.remove_boilerplate(frame(spark, [])).collect() == []


def test_held_out_accuracy_of_the_text_models(spark):
    letters = {"fil": "etaoinshr", "fi": "äöüßcnrhk", "cc": "éèçaouxvl"}
    rows = [(k, words(40, letters=letters[x]), x, f"{x}.example.org") for k, x in enumerate(["fil", "fi", "cc"] * 60)]
    told = langid.held_out_accuracy(frame(spark, rows)).first()
    assert told.rows > 50 and told.accuracy == 1.0
    # declared codes of any length are their own
    out = {r.doc_id: r.lang_pred for r in langid.identify_documents(frame(spark, [*rows, (900, "7 7 7", "fil", None), (901, "7 7 7", "fi", None)])).collect()}
    assert out[900] == "fil" and out[901] == "fi"


def test_sample_of_the_language_models_is_bounded(spark):
    rows = [(7, words(20), "aa", "h")] * 300 + [(k, words(20), "aa", "h") for k in range(1000, 1100)] + [(k, words(20, letters="xyzq"), "bb", "h") for k in range(2000, 2050)]
    langs, table = langid.train(frame(spark, rows), sample_rows=40)
    assert langs == ["aa", "bb"] and np.isfinite(table).all()


def test_pages_by_all_evidence(spark):
    letters = {"aa": "etaoinshr", "bb": "äöüßcnrhk"}
    docs = frame(spark, [(k, words(40, letters=letters[x]), x, "h") for k, x in enumerate(["aa", "bb"] * 40)])
    html = lambda x, body: f'<html lang="{x}"><script>var etaoin = 1</script><p>{body}</p></html>'
    rows = [(k, f"https://w{k % 3}.site{i}.{x}x/p", html(x, words(30, letters=letters[x]))) for i, x in enumerate(["aa", "bb"]) for k in range(i * 100, i * 100 + 30)]
    rows += [(500, "https://w0.site0.aax/q", html("aa", "1 2 3")), (501, "https://new.site1.bbx/q", "<p>4 5</p>"), (502, None, None), (None, "http://x.aax/", "<b>")]
    out = {r.doc_id: r.lang_pred for r in langid.identify_pages(spark.createDataFrame(rows, "page_id long, url string, html string"), docs).collect()}
    assert len(out) == len(rows)
    assert all(out[k] == "aa" for k in range(30)) and all(out[100 + k] == "bb" for k in range(30))
    assert out[500] == "aa" and out[501] == "bb"


def test_replicas_of_different_height_descend_one_tree(spark, monkeypatch):
    p = pages(spark, 3000)
    archive = fixity.records(p, 16)
    bad = archive.where("page_id < 2000").withColumn("record", F.when(F.col("page_id") == 7, F.concat("record", F.lit(b"!"))).otherwise(F.col("record")))
    whole = fixity._leaf_faults
    seen = []
    monkeypatch.setattr(fixity, "_leaf_faults", lambda a, b, n: seen.append(n) or whole(a, b, n))
    got = {(r.page_id, r.fault) for r in fixity.audit(fixity.leaves(archive), fixity.leaves(bad)).collect()}
    assert got == {(7, "corrupt")} | {(k, "missing") for k in range(2000, 3000)} and seen[0] is not None
    # one record a file, moved bytes, ids below 0 and none
    few = spark.createDataFrame([(-5000, "u", "x"), (None, "v", "y"), (None, "w", "z"), (10**12, "u", "q"), (4, None, None), (4, None, None)], "page_id long, url string, html string")
    one = fixity.records(few)
    moved = one.withColumn("offset", F.when(F.col("page_id") == 10**12, F.col("offset") + 1).otherwise(F.col("offset")))
    assert [r.page_id for r in fixity.audit(fixity.leaves(one), fixity.leaves(moved)).collect()] == [10**12]
    assert fixity.audit(fixity.leaves(one), fixity.leaves(one)).collect() == []
    assert fixity.audit(fixity.leaves(one), fixity.leaves(one.where("false"))).count() == 6


def test_secrets_of_letters_and_held_out_figures(spark):
    rng = random.Random(6)
    pick = lambda n, a: "".join(rng.choice(a) for _ in range(n))
    rows, known = [], []
    for k in range(300):
        kind = k % 5
        piece = [f"password: {pick(12, 'abcdefghXYZ')}", f'api_key="{pick(24, "0123456789abcdef")}"', pick(16, "0123456789"), f"the key word {words(1)}", f"see http://h{k}.example.com/a1"][kind]
        rows.append((k, f"{words(8)} {piece} {words(5)}", "en", "a"))
    found = secrets.findings(frame(spark, rows + ODD))
    pieces = {r.piece.strip('"') for r in found.collect()}
    assert all(t.split("password: ")[1].split()[0] in pieces for _, t, _, _ in rows if "password: " in t)
    described = secrets.described(found, secrets.dictionary(frame(spark, rows))).cache()
    known = described.select("doc_id", "pos", (F.col("doc_id") % 5).isin(0, 1).alias("secret")).where("doc_id < 300")
    labelled = secrets.label_findings(described, known)
    figures = secrets.held_out(labelled).first()
    assert figures.findings > 20 and figures.precision >= 0.95 and figures.recall >= 0.95
    scanned = secrets.scan(frame(spark, rows + ODD), labelled).where("is_secret").select("doc_id").distinct().collect()
    assert {r.doc_id for r in scanned} >= {k for k in range(300) if k % 5 in (0, 1)}
    assert secrets.scan(frame(spark, [])).collect() == []
