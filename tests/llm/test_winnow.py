"""Short texts, unspaced texts and the guaranteed length of a shared passage."""

from __future__ import annotations

import random

from claimjoin.llm import winnow

RNG = random.Random(51)
SCHEMA = "doc_id long, text string"


def words(n: int, letters: str = "etaoinshr") -> str:
    return " ".join("".join(RNG.choice(letters) for _ in range(RNG.randint(4, 8))) for _ in range(n))


def test_an_edit_of_a_short_or_unspaced_text_is_near(spark):
    spaced = {k: words(RNG.randint(10, 39)) for k in range(40)}
    unspaced = {100 + k: "".join(chr(0x4E00 + RNG.randrange(3000)) for _ in range(RNG.randint(50, 400))) for k in range(20)}
    astral = {200 + k: "".join(chr(0x20000 + RNG.randrange(3000)) for _ in range(80)) for k in range(5)}
    texts = spaced | unspaced | astral | {300: "q7" + "".join(RNG.choice("etaoinshr") for _ in range(30000))}
    out = {r.doc_id: r for r in winnow.compare_with_edits(spark.createDataFrame(list(texts.items()), SCHEMA)).collect()}
    assert sorted(out) == sorted(texts)
    assert [k for k, r in out.items() if r.near_edited == 0] == []
    assert out[300].near_edited > 0.25


def test_shared_passage_of_23_characters_has_a_common_fingerprint(spark):
    rows = []
    for k in range(30):
        shared = words(9)[:23].replace(" ", "é")
        rows += [(2 * k, f"{words(RNG.randint(3, 60))} {shared}{words(RNG.randint(3, 60))}"), (2 * k + 1, f"{words(RNG.randint(3, 60), 'vwxyzbcd')}{shared} {words(5, 'vwxyzbcd')}")]
    sets = {r.doc_id: {x.hash for x in r.fingerprint} for r in winnow.fingerprints(spark.createDataFrame(rows, SCHEMA)).collect()}
    assert all(sets[2 * k] & sets[2 * k + 1] for k in range(30))


def test_white_space_makes_no_difference(spark):
    text = words(60)
    rows = [(1, text), (2, text.replace(" ", " \n\t ", 9)), (3, text.replace(" ", "\n"))]
    assert len({str(r.fingerprint) for r in winnow.fingerprints(spark.createDataFrame(rows, SCHEMA)).collect()}) == 1


def direct(spark, texts: list[str]) -> list[tuple[str, set]]:
    rows = winnow.winnowed(spark.createDataFrame(list(enumerate(texts)), SCHEMA), "text", "fp").orderBy("doc_id")
    return [(r.p, set(r.h)) for r in rows.select(winnow.printed(rows.fp).alias("p"), winnow.hashes(rows.fp).alias("h")).collect()]


def test_edits_and_likenesses_equal_those_computed_from_the_whole_edit(spark):
    gap = lambda t: t.replace(" ", RNG.choice(["  ", " \n", "\t "]), RNG.randint(0, 4))
    rows = [(k * 2, gap(words(RNG.randint(1, 40)))) for k in range(60)] + [(1, ""), (3, None), (5, "   "), (7, "x"), (9, "ab" * 11 + " "), (11, " " * 30), (13, "\U00020000" * 50), (15, "y" * 45), (17, "q" * 23), (19, "w" * 22)]
    rows += [(21, "two texts of one id " * 4), (21, "the other text of it " * 3), (23, "a repeated row " * 5), (23, "a repeated row " * 5), ((1 << 63) - 1, "the greatest id " * 4), (-(1 << 63), "the least id " * 3), (None, "a row without id " * 3)]
    out = winnow.compare_with_edits(spark.createDataFrame(rows, SCHEMA)).collect()
    assert len(out) == len(rows)
    text = {}
    for i, t in rows:
        text.setdefault(i, t or "")
    ids = sorted(k for k in text if k is not None)
    checked = 0
    for r in out:
        if r.doc_id is None or r.doc_id == 21 or r.next_id in (None, 21):
            continue
        follower = ids[(ids.index(r.doc_id) + 1) % len(ids)]
        assert r.next_id == follower
        own, other = text[r.doc_id], text[follower]
        edit = own[: len(own) - len(own) // 2] + other[: len(own) // 2]
        (p, a), (q, b), (_, c) = direct(spark, [own, edit, other]) if checked < 25 else ((r.fingerprint, set()), (r.edited_fingerprint, set()), ("", set()))
        assert r.fingerprint == p and r.edited_fingerprint == q
        if checked < 25:
            assert r.near_edited == len(a & b) / len(a | b) and r.near_next == len(a & c) / len(a | c)
        checked += 1
    assert checked > 60
    assert winnow.compare_with_edits(spark.createDataFrame([], SCHEMA)).collect() == []
    alone = winnow.compare_with_edits(spark.createDataFrame([(4, "only one document here, its own next")], SCHEMA)).collect()
    assert alone[0].next_id == 4 and alone[0].near_next == 1.0
