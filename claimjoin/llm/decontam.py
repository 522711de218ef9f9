"""Benchmark decontamination: BM25 index of test items, block-max pruning, overlap check.

The test items are indexed once: impacts (idf times saturated term frequency) are
divided by the item's own full score, so one threshold holds for all items. Items
are numbered in blocks, and every term keeps its greatest impact in each block.
Every document is cut into overlapping passages, each long enough to hold any item
whole; each passage is a query. A block whose summed maxima stay below the
threshold is skipped: its postings are not read (weak AND over blocks); in the others
every item is scored, and *all* items at or above the threshold are retrieved, not a top k. A
retrieved pair is a leak if enough of the item's question and of its answer (its
last sentence) occurs in the document as word grams. A part of fewer than ``GRAM``
words is one gram of its own length, sought among the document's grams of that length;
so an item that is only one or two words is found wherever these stand.

The index is broadcast only up to ``INDEX_BYTES`` of item text; larger sets are
split into shards of at most that size and each shard makes one pass. Item count, mean
and greatest length and document frequencies are those of all items, counted before any
shard is made, so a score is the same however many shards there are.

Null and empty texts and items match nothing; repeated rows give repeated pairs;
empty tables give empty results; further columns are ignored.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import doc_key, freeing, text_hash, written

INDEX_BYTES = 32 << 20
BLOCK_ITEMS = 16
GRAM = 3
_WORD = re.compile(r"\w+")
_SENTENCE = re.compile(r"(?<=[.!?])\s+")
SCHEMA = "doc_id long, item_id long, score double, question_overlap double, answer_overlap double"


def words(text: str) -> list[str]:
    return _WORD.findall(text.lower())


def word_grams(tokens: list[str], n: int = GRAM) -> set[tuple[str, ...]]:
    return {tuple(tokens[i : i + n]) for i in range(max(1, len(tokens) - n + 1))} if tokens else set()


def question_answer(text: str) -> tuple[list[str], list[str]]:
    """Words of all but the last sentence, and of the last one (of the whole if there is one)."""
    parts = [p for p in _SENTENCE.split(text.strip()) if words(p)]
    if len(parts) < 2:
        return words(text), words(text)
    return words(" ".join(parts[:-1])), words(parts[-1])


@dataclass
class Index:
    """Compressed rows: term to items with impacts, and term to blocks with greatest impacts."""

    terms: dict[str, int]
    item_ids: np.ndarray
    post_at: np.ndarray
    post_item: np.ndarray
    post_impact: np.ndarray
    block_at: np.ndarray
    block_no: np.ndarray
    block_max: np.ndarray
    block_post: np.ndarray
    longest: int
    questions: list[set]
    answers: list[set]


@dataclass
class Totals:
    """Counts over all items: how many, their mean and greatest length, and items by word (of the words asked for)."""

    items: int
    mean: float
    longest: int
    frequency: Counter

    @classmethod
    def of(cls, items: list[tuple[int, str]]) -> Totals:
        split = [words(t) for _, t in items]
        lengths = [len(w) for w in split]
        return cls(len(items), sum(lengths) / max(1, len(lengths)), max(lengths, default=1), Counter(w for c in split for w in set(c)))


def build_index(items: list[tuple[int, str]], k1: float = 1.2, b: float = 0.75, totals: Totals | None = None) -> Index:
    items = [(i, t) for i, t in items if t and words(t)]
    totals = totals or Totals.of(items)
    counts = [Counter(words(t)) for _, t in items]
    terms = {w: k for k, w in enumerate(sorted({w for c in counts for w in c}))}
    rows: list[tuple[int, int, float]] = []
    for n, c in enumerate(counts):
        length = sum(c.values())
        raw = {w: math.log(1 + (totals.items - totals.frequency[w] + 0.5) / (totals.frequency[w] + 0.5)) * tf * (k1 + 1) / (tf + k1 * (1 - b + b * length / totals.mean)) for w, tf in c.items()}
        full = sum(raw.values())
        rows += [(terms[w], n, x / full) for w, x in raw.items()]
    rows.sort()
    t, d, x = (np.array(col) for col in zip(*rows, strict=True)) if rows else (np.zeros(0, int), np.zeros(0, int), np.zeros(0))
    at = np.searchsorted(t, np.arange(len(terms) + 1))
    block = d // BLOCK_ITEMS
    key = t.astype(np.int64) * (len(items) // BLOCK_ITEMS + 1) + block
    first = np.flatnonzero(np.r_[True, key[1:] != key[:-1]]) if len(key) else np.zeros(0, int)
    greatest = np.maximum.reduceat(x, first) if len(first) else np.zeros(0)
    block_at = np.searchsorted(t[first], np.arange(len(terms) + 1)) if len(first) else np.zeros(len(terms) + 1, int)
    split = [question_answer(text) for _, text in items]
    return Index(terms, np.array([i for i, _ in items], np.int64), at, d, x, block_at, block[first] if len(first) else np.zeros(0, int), greatest, np.r_[first, len(t)], totals.longest, [word_grams(q) for q, _ in split], [word_grams(a) for _, a in split])


def _expand(at: np.ndarray, terms: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For rows of ``terms``: index of the row, and of each of its entries in a compressed table."""
    n = at[terms + 1] - at[terms]
    row = np.repeat(np.arange(len(terms)), n)
    return row, np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n) + at[terms][row]


def retrieve(index: Index, queries: np.ndarray, terms: np.ndarray, threshold: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """All ``(query, item, score)`` at or above the threshold; ``(queries, terms)`` distinct and sorted."""
    none = np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)
    if not len(terms):
        return none
    blocks = int(index.block_no.max()) + 1
    row, entry = _expand(index.block_at, terms)
    query = queries[row]
    # only blocks that a query touches have a bound
    pair, inverse = np.unique(query * blocks + index.block_no[entry], return_inverse=True)
    open_blocks = np.bincount(inverse, index.block_max[entry]) >= threshold - 1e-9
    read = open_blocks[inverse]
    query, entry = query[read], entry[read]
    if not len(entry):
        return none
    row, place = _expand(index.block_post, entry)
    key, inverse = np.unique(query[row] * len(index.item_ids) + index.post_item[place], return_inverse=True)
    score = np.bincount(inverse, index.post_impact[place])
    hit = score >= threshold - 1e-9
    return key[hit] // len(index.item_ids), key[hit] % len(index.item_ids), score[hit]


def overlap(need: set, have: set) -> float:
    return len(need & have) / len(need) if need else 0.0


def gram_size(need: set) -> int:
    """Words of each gram of an item's part: fewer than ``GRAM`` if the part is shorter."""
    return len(next(iter(need), ())) or GRAM


def _searched(shared, threshold: float, question_min: float, answer_min: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index: Index = shared.value
        find, stride = index.terms.get, max(1, index.longest)
        for batch in batches:
            ids, texts = batch.column(0).to_pylist(), batch.column(1)
            out: list[tuple] = []
            for i in range(0, len(ids), 64):
                held: list[list[str]] = []
                parts: list[np.ndarray] = []
                owner: list[int] = []
                made = 0
                for k, text in enumerate(texts[i : i + 64].to_pylist()):
                    tokens = words(text or "")
                    held.append(tokens)
                    found = np.array([find(w, -1) for w in tokens], np.int64)
                    at = np.flatnonzero(found >= 0)
                    n = max(1, -(-len(tokens) // stride) - 1)  # windows of two strides, one stride apart
                    window = at // stride
                    for shift in (0, 1):
                        w = window - shift
                        ok = (w >= 0) & (w < n)
                        parts.append(((made + w[ok]) * len(index.terms) + found[at[ok]]))
                    owner += [k] * n
                    made += n
                both = np.unique(np.concatenate(parts)) if parts else np.zeros(0, np.int64)
                query, item, score = retrieve(index, both // max(1, len(index.terms)), both % max(1, len(index.terms)), threshold)
                best: dict[tuple[int, int], float] = {}
                for q, t, s in zip(query.tolist(), item.tolist(), score.tolist(), strict=True):
                    pair = (owner[q], t)
                    best[pair] = max(best.get(pair, 0.0), s)
                grams: dict[tuple[int, int], set] = {}

                def share(k: int, need: set) -> float:
                    at = (k, gram_size(need))
                    if at not in grams:
                        grams[at] = word_grams(held[k], at[1])
                    return overlap(need, grams[at])

                for (k, t), s in best.items():
                    asked, answered = share(k, index.questions[t]), share(k, index.answers[t])
                    if asked >= question_min and answered >= answer_min:
                        out.append((ids[i + k], int(index.item_ids[t]), s, asked, answered))
            cols = list(zip(*out, strict=True)) or [()] * 5
            yield pa.record_batch([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.float64(), pa.float64(), pa.float64()), strict=True)], names=["doc_id", "item_id", "score", "question_overlap", "answer_overlap"])

    return run


def _counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Words of items, each with the item's number: what document frequencies are counted from."""
    for batch in batches:
        shard, word = [], []
        for s, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            mine = set(words(text))
            shard += [s] * len(mine)
            word += mine
        yield pa.record_batch([pa.array(shard, pa.int32()), pa.array(word, pa.string())], names=["shard", "word"])


def _measured(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        yield pa.record_batch([pa.array([len(words(t)) for t in batch.column(0).to_pylist()], pa.int64())], names=["n"])


def leaks(docs: DataFrame, items: DataFrame, threshold: float = 0.5, question_min: float = 0.5, answer_min: float = 0.5, index_bytes: int = INDEX_BYTES) -> DataFrame:
    """Pairs ``doc_id, item_id`` of documents that hold a test item, with score and overlaps."""
    spark = docs.sparkSession
    items = items.select(F.col("item_id").cast("long"), "text").where("text is not null")
    total = items.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
    shards = 1 if total <= index_bytes else 2 * -(-total // index_bytes)
    rows = docs.select(F.col("doc_id").cast("long"), F.coalesce("text", F.lit("")).alias("text"))
    find = lambda index: rows.mapInArrow(freeing(_searched(spark.sparkContext.broadcast(index), threshold, question_min, answer_min)), SCHEMA)
    if shards == 1:
        return find(build_index([tuple(r) for r in items.collect()]))  # bounded by index_bytes
    dealt = items.withColumn("shard", F.pmod(F.xxhash64("item_id", "text"), F.lit(shards)).cast("int"))
    size = dealt.select("text").mapInArrow(freeing(_measured), "n long").where("n > 0").agg(F.count("*"), F.avg("n"), F.max("n")).first()
    by_word = dealt.select("shard", "text").mapInArrow(freeing(_counted), "shard int, word string").groupBy("word", "shard").agg(F.count("*").alias("n"))
    known = written(by_word.withColumn("all", F.sum("n").over(Window.partitionBy("word"))), "decontam-words")
    found = None
    for s in range(shards):
        part = [tuple(r) for r in dealt.where(F.col("shard") == s).select("item_id", "text").collect()]  # about index_bytes / 2
        frequency = Counter({r["word"]: r["all"] for r in known.where(F.col("shard") == s).select("word", "all").collect()})  # words of that shard
        one = find(build_index(part, totals=Totals(size[0], size[1] or 1.0, size[2] or 1, frequency)))
        found = one if found is None else found.unionByName(one)
    return found


def decontaminated(docs: DataFrame, items: DataFrame, **options: float) -> DataFrame:
    """``docs`` without the documents that hold a test item; columns as they were. A row is
    known by its id and a hash of its text."""
    rows = docs.withColumn("_key", doc_key()).withColumn("_th", text_hash())
    named = rows.select(F.xxhash64("_key", "_th").alias("doc_id"), "text")
    bad = leaks(named, items, **options).select(F.col("doc_id").alias("_bad")).distinct()
    return rows.withColumn("_bad", F.xxhash64("_key", "_th")).join(bad, "_bad", "left_anti").select(*docs.columns)
