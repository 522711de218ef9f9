from __future__ import annotations

import collections
import hashlib
import random

from claimjoin.llm.suffix_dedup import remove_repeats

WIDTH = 40


def brute(texts: dict[int, str | None]) -> dict[int, tuple]:
    data = {k: (t or "").encode() for k, t in texts.items()}
    seen = collections.Counter(b[i : i + WIDTH] for b in data.values() for i in range(len(b) - WIDTH + 1))
    out = {}
    for k, b in data.items():
        gone = bytearray(len(b))
        for i in range(len(b) - WIDTH + 1):
            if seen[b[i : i + WIDTH]] > 1:
                gone[i : i + WIDTH] = b"\x01" * WIDTH
        runs = sum(1 for i in range(len(b)) if gone[i] and (i == 0 or not gone[i - 1]))
        out[k] = (len(b), sum(gone), runs, hashlib.sha256(bytes(x for x, g in zip(b, gone, strict=True) if not g)).hexdigest())
    return out


def run(spark, texts):
    docs = spark.createDataFrame([(k, t, 7) for k, t in texts.items()], "doc_id long, text string, n_bytes int")
    return {r[0]: tuple(r[1:5]) for r in remove_repeats(docs, WIDTH).collect()}


def test_equals_brute_force(spark):
    rng = random.Random(3)
    word = lambda: "".join(rng.choice("abé") for _ in range(rng.randint(1, 4)))
    shared = [" ".join(word() for _ in range(n)) for n in (8, 20, 40, 90)]
    texts: dict[int, str | None] = {0: None, 1: "", 2: "short", 3: "be " * 120, 4: "x" * 300}
    for k in range(5, 60):
        parts = [" ".join(word() for _ in range(rng.randint(0, 60))), rng.choice(shared), " ".join(word() for _ in range(rng.randint(0, 30)))]
        if rng.random() < 0.3:
            parts.append(rng.choice(shared)[rng.randint(0, 9) :])
        texts[k] = " ".join(parts)
    texts[60] = texts[59]
    texts[61] = texts[58][:50] + "Q" + texts[58][51:]
    assert run(spark, texts) == brute(texts)


def test_empty_table(spark):
    assert run(spark, {}) == {}


def test_repeated_ids_null_ids_and_repeated_rows(spark):
    a, b, c = "a text that stands twice in the table, under two ids " * 3, "a text that occurs only once, under the first id and nowhere else at all", "no id"
    rows = [(1, a), (1, b), (2, a), (None, c * 30), (3, None), (4, "repeated row that is long enough for a window or two of them"), (4, "repeated row that is long enough for a window or two of them")]
    out = remove_repeats(spark.createDataFrame(rows, "doc_id long, text string"), WIDTH).collect()
    got = sorted((r.doc_id or 0, r.n_bytes, r.n_removed) for r in out)
    assert got == sorted([(1, len(a), len(a)), (1, len(b), 0), (2, len(a), len(a)), (0, 150, 150), (3, 0, 0)] + [(4, len(rows[5][1]), len(rows[5][1]))] * 2)
