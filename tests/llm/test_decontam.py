"""Items with a part of one or two words."""

from __future__ import annotations

import random

import pytest

from claimjoin.llm import decontam

RNG = random.Random(31)


def words(n: int) -> str:
    return " ".join("".join(RNG.choice("etaoinshr") for _ in range(RNG.randint(4, 8))) for _ in range(n))


@pytest.mark.parametrize("asked,answered", [(12, 1), (12, 2), (1, 12), (2, 12), (1, 1), (2, 2), (12, 3)])
def test_items_with_a_short_part_are_found(spark, asked, answered):
    items = [(k, f"{words(asked).capitalize()}. {words(answered).capitalize()}.") for k in range(8)]
    docs = [(k, f"{words(60)} {items[k][1]} {words(60)}") for k in range(8)] + [(100 + k, words(120)) for k in range(8)]
    # the long part without the short one, and the short one alone
    parts = [sorted(x.split(". "), key=len) for _, x in items]
    docs += [(200 + k, f"{words(60)} {parts[k][1]} {words(60)}") for k in range(8)] + [(300 + k, f"{words(60)} {parts[k][0]} {words(60)}") for k in range(8)]
    found = decontam.leaks(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string"))
    assert {(r.doc_id, r.item_id) for r in found.collect()} == {(k, k) for k in range(8)}
