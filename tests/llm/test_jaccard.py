from __future__ import annotations

import random

from claimjoin.llm.jaccard import near_classes, one_of_each


def shingles(text: str | None) -> frozenset:
    w = (text or "").split()
    return frozenset(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))) if w else frozenset()


def brute(texts: dict[int, str | None]) -> dict[int, tuple[int, int]]:
    sets = {k: shingles(t) for k, t in texts.items()}
    up = {k: k for k in sets}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    links = dict.fromkeys(sets, 0)
    for a in sets:
        for b in sets:
            if a < b and sets[a] and sets[b] and len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b]):
                links[a] += 1
                links[b] += 1
                x, y = find(a), find(b)
                up[max(x, y)] = min(x, y)
    return {k: (find(k), links[k]) for k in sets}


def texts() -> dict[int, str | None]:
    rng = random.Random(5)
    word = lambda: "".join(rng.choice("abcdeé") for _ in range(rng.randint(1, 5)))
    shared = [word() for _ in range(40)]
    out: dict[int, str | None] = {0: None, 1: "", 2: "two words", 3: "two  words", 4: "  ", 5: "other words"}
    for base in range(12):
        body = [word() for _ in range(rng.randint(30, 160))] + shared * (base % 2)
        for _ in range(rng.randint(1, 5)):
            copy = list(body)
            for _ in range(rng.randint(0, 3)):
                copy[rng.randrange(len(copy))] = word()
            out[len(out)] = " ".join(copy)
    body = [word() for _ in range(120)]
    for k in range(60):  # one large group of near copies
        copy = list(body)
        copy[2 * k] = word()
        out[len(out)] = " ".join(copy)
    out[len(out)] = out[10]
    return out


def frame(spark, rows):
    return spark.createDataFrame([(k, t, 1) for k, t in rows.items()], "doc_id long, text string, size int")


def test_equals_brute_force(spark):
    rows = texts()
    got = {r.doc_id: (r.class_id, r.n_links) for r in near_classes(frame(spark, rows), bucket=8, block=16).collect()}
    assert got == brute(rows)


def test_one_of_each_and_empty(spark):
    rows = texts()
    expected = sorted({c for c, _ in brute(rows).values()})
    assert sorted(r.doc_id for r in one_of_each(frame(spark, rows)).collect()) == expected
    assert one_of_each(frame(spark, {})).collect() == []


def test_repeated_ids_with_other_texts_stay_apart(spark):
    rng = random.Random(8)
    text = lambda: " ".join("".join(rng.choice("abcdefgh") for _ in range(5)) for _ in range(40))
    a, b = text(), text()
    rows = [(1, a, 0), (1, b, 0), (2, a, 0), (3, b, 0), (3, b, 0), (None, text(), 0), (None, None, 0), (5, None, 0)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, size int")
    out = near_classes(docs).collect()
    assert len(out) == len(rows)
    of = {}
    for r, (i, t, _) in zip(sorted(out, key=lambda r: (r.doc_id or 0, r.n_links)), sorted(rows, key=lambda r: (r[0] or 0)), strict=True):
        of.setdefault(r.class_id, []).append(r.n_links)
    assert sorted(len(v) for v in of.values()) == [1, 1, 1, 2, 3]
    kept = one_of_each(docs).collect()
    assert sorted(str(r.text) for r in kept) == sorted([a, b, str(None), str(None), next(t for i, t, _ in rows if i is None and t)])


def hot(spark):
    """A passage that most texts share, a large family of near copies, and a template with small differences."""
    rng = random.Random(13)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(6))
    passage, body, template = [word() for _ in range(30)], [word() for _ in range(100)], [word() for _ in range(60)]
    out = {}
    for _ in range(150):
        out[len(out)] = " ".join([word() for _ in range(rng.randint(15, 40))] + passage + [word() for _ in range(rng.randint(5, 20))])
    for k in range(60):
        base = out[k].split()
        base[rng.randrange(len(base))] = word()
        out[len(out)] = " ".join(base)
    for _ in range(120):
        copy = list(body)
        for _ in range(rng.randint(1, 3)):
            copy[rng.randrange(len(copy))] = word()
        out[len(out)] = " ".join(copy)
    for _ in range(80):
        out[len(out)] = " ".join(template + [word() for _ in range(rng.choice([2, 6, 9]))])
    return out


def test_hot_passages_families_and_templates_equal_brute_force(spark):
    rows = hot(spark)
    got = {r.doc_id: (r.class_id, r.n_links) for r in near_classes(frame(spark, rows), bucket=8, block=32).collect()}
    assert got == brute(rows)
