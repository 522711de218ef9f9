"""Removal of repeated byte windows by depth-limited radix passes over suffixes.

Suffixes are compared through ``width`` bytes only, digit by digit, and a group
that has come down to one member leaves after each pass; what is left in equal
groups after the last digit are exactly the repeated windows.

* Digit 1 is the window's *anchor*, its least-hash gram of ``GRAM`` bytes. Equal
  windows have equal anchors at equal places, so all windows that share one
  anchor occurrence travel as one row: about one row per 85 bytes.
* Digit 2 is everything that those windows cover, then blocks of ``BLOCK`` starts.
* Digit 3 is the window itself, only for blocks that pass 2 left open.

Each pass is one exchange by its leading digit. A row of a pass has the leading
digit ``outer`` and the longer one ``inner``: an ``inner`` seen twice settles all
windows of the row as repeated; an ``outer`` with one ``inner`` settles the row
too; only the rest goes on. Digits are 64-bit hashes below a 64-bit leading hash.

Texts: null counts as empty; texts under ``width`` bytes lose nothing; repeated
rows repeat each other's windows; rows are known by a 64-bit hash of id and text, so
other texts of a repeated id stay apart; an empty table gives an empty result;
further columns are ignored. The longest text must fit a task's memory about 40 times.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import as_binary, chunks, freeing, row_key, written
from .rolling import Spans, mix, window_min

GRAM = 32
BLOCK = 16
ROW = "key long, lo int, hi int, at int, outer long, inner long, times int"
_C1, _C2, _C3 = (np.uint64(x) for x in (0xA24BAED4963EE407, 0x9FB21C651E98DF25, 0xD6E8FEB86659FD93))


def _u(x: np.ndarray) -> np.ndarray:
    return x.astype(np.uint64)


def anchor_spans(data: np.ndarray, offsets: np.ndarray, width: int):
    """Runs of window starts with one anchor: first start, last start, anchor, digits."""
    spans = Spans(data)
    gram = min(GRAM, width)
    grams = mix(spans.rolling(gram))
    places = np.uint64((1 << max(1, len(data).bit_length())) - 1)
    least = window_min((grams & ~places) | np.arange(len(grams), dtype=np.uint64), width - gram + 1)
    lengths = np.diff(offsets)
    edge = np.zeros(len(data) + 2, np.int32)
    long_enough = lengths >= width
    np.add.at(edge, offsets[:-1][long_enough], 1)
    np.add.at(edge, offsets[1:][long_enough] - width + 1, -1)
    starts = np.flatnonzero(np.cumsum(edge[: len(least)]) > 0)
    if not len(starts):
        return (np.zeros(0, np.int64),) * 3 + (np.zeros(0, np.uint64),) * 2
    anchor = (least[starts] & places).astype(np.int64)
    first = np.flatnonzero(np.r_[True, anchor[1:] != anchor[:-1]])
    last = np.r_[first[1:] - 1, len(starts) - 1]
    lo, hi, at = starts[first], starts[last], anchor[first]
    inner = mix(spans.spans(lo, hi + width) + _C1 * _u(at - lo) + _C2 * _u(hi - lo))
    return lo, hi, at, grams[at], inner


def _anchors(width: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keys = batch.column(0).to_numpy(zero_copy_only=False)
            data, offsets = as_binary(batch.column(1))
            for i, j in chunks(offsets):
                off = offsets[i : j + 1] - offsets[i]
                lo, hi, at, outer, inner = anchor_spans(data[offsets[i] : offsets[j]], off, width)
                doc = np.searchsorted(off, lo, "right") - 1
                base = off[doc]
                # what a document repeats itself counts twice at its first place; its other places are
                # settled and leave the passes as merged runs, each under a leading digit of its own
                order = np.lexsort((lo, inner, outer, doc))
                same = (doc[order][1:] == doc[order][:-1]) & (outer[order][1:] == outer[order][:-1]) & (inner[order][1:] == inner[order][:-1])
                new = np.r_[np.ones(min(1, len(lo)), bool), ~same]
                group = np.cumsum(new) - 1
                times = np.zeros(len(lo), np.int32)
                times[order] = np.where(new, np.minimum(np.bincount(group)[group], 2), 0)
                first = times > 0
                own = np.flatnonzero(~first)
                start = np.flatnonzero(np.r_[True, (lo[own][1:] > hi[own][:-1] + 1) | (doc[own][1:] != doc[own][:-1])]) if len(own) else own
                run_lo, run_hi, run_doc = lo[own][start], hi[own][np.r_[start[1:] - 1, len(own) - 1].astype(np.int64)] if len(own) else lo[own], doc[own][start]
                alone = mix(_u(run_lo) + _C2 * keys[i:j][run_doc].astype(np.int64).view(np.uint64))
                parts = (
                    (doc[first], lo[first], hi[first], at[first], outer[first], inner[first], times[first]),
                    (run_doc, run_lo, run_hi, run_lo, alone, alone, np.full(len(run_lo), 2, np.int32)),
                )
                for d, x_lo, x_hi, x_at, x_outer, x_inner, x_times in parts:
                    base = off[d]
                    yield pa.record_batch([pa.array(x) for x in (keys[i:j][d], (x_lo - base).astype(np.int32), (x_hi - base).astype(np.int32), (x_at - base).astype(np.int32), x_outer.view(np.int64), x_inner.view(np.int64), x_times)], names=["key", "lo", "hi", "at", "outer", "inner", "times"])

    return run


def _narrowed(width: int, block: int):
    """Rows of the next digit for the listed runs of window starts of each text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keys = batch.column(0).to_numpy(zero_copy_only=False)
            data, offsets = as_binary(batch.column(1))
            lists = batch.column(2)
            where = np.asarray(lists.offsets)
            parts = lists.values
            col = {f.name: parts.field(k).to_numpy(zero_copy_only=False) for k, f in enumerate(parts.type)}
            for i, j in chunks(offsets):
                a, b = where[i], where[j]
                if a == b:
                    continue
                row = np.repeat(np.arange(i, j), np.diff(where[i : j + 1]))
                base = offsets[row] - offsets[i]
                lo, hi, at = (col[k][a:b].astype(np.int64) + base for k in ("lo", "hi", "at"))
                spans = Spans(data[offsets[i] : offsets[j]])
                b_lo, b_hi = (at - hi) // block, (at - lo) // block
                n = b_hi - b_lo + 1
                src = np.repeat(np.arange(len(lo)), n)
                k = np.arange(len(src)) - np.repeat(np.cumsum(n) - n, n) + b_lo[src]
                core = at[src] - block * k
                s_lo, s_hi = np.maximum(lo[src], core - block + 1), np.minimum(hi[src], core)
                outer = mix(mix(spans.spans(core, core - block + 1 + width) + _C3 * _u(k)) ^ _u(col["lead"][a:b][src].view(np.uint64) * _C1))
                inner = mix(spans.spans(s_lo, s_hi + width) + _C1 * _u(core - s_lo) + _C2 * _u(s_hi - s_lo))
                shift = base[src]
                yield pa.record_batch([pa.array(x) for x in (keys[row][src], (s_lo - shift).astype(np.int32), (s_hi - shift).astype(np.int32), (at[src] - shift).astype(np.int32), outer.view(np.int64), inner.view(np.int64), np.minimum(col["n"][a:b][src], 2).astype(np.int32))], names=["key", "lo", "hi", "at", "outer", "inner", "times"])

    return run


def _digit_pass(rows: DataFrame) -> DataFrame:
    """Keep rows that are repeated (``n`` > 1) or still open (``open``), by one exchange on ``outer``."""
    lead, both = Window.partitionBy("outer"), Window.partitionBy("outer", "inner")
    return (
        rows.withColumn("least", F.min("inner").over(lead))
        .withColumn("most", F.max("inner").over(lead))
        .withColumn("n", F.sum("times").over(both))
        .withColumn("rn", F.row_number().over(both.orderBy(F.desc("times"), "key", "lo")))
        .withColumn("open", F.col("least") != F.col("most"))
        .where("n > 1 or open")
        .select("key", "lo", "hi", "at", "outer", "n", "rn", "open")
    )


def _listed(rows: DataFrame) -> DataFrame:
    """One row per document: the runs of starts that the next digit must look into."""
    return rows.where("open and rn = 1").groupBy("key").agg(F.collect_list(F.struct("lo", "hi", "at", "n", F.col("outer").alias("lead"))).alias("parts"))


def _cleaned(width: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column(0)
            data, offsets = as_binary(batch.column(1))
            lists = batch.column(2)
            out: list[tuple[int, int, int, str]] = []
            for r in range(batch.num_rows):
                text = data[offsets[r] : offsets[r + 1]]
                removed, runs = 0, 0
                kept = text
                if lists[r].is_valid and len(lists[r]):
                    parts = lists[r].values
                    lo = parts.field(0).to_numpy(zero_copy_only=False).astype(np.int64)
                    hi = np.minimum(parts.field(1).to_numpy(zero_copy_only=False).astype(np.int64), len(text))
                    lo = np.minimum(lo, hi)
                    edge = np.zeros(len(text) + 1, np.int32)
                    np.add.at(edge, lo, 1)
                    np.add.at(edge, hi, -1)
                    gone = np.cumsum(edge[:-1]) > 0
                    removed = int(gone.sum())
                    runs = int((np.diff(gone.astype(np.int8), prepend=0) == 1).sum())
                    kept = text[~gone]
                out.append((len(text), removed, runs, hashlib.sha256(kept.tobytes()).hexdigest()))
            cols = list(zip(*out, strict=True)) or [[], [], [], []]
            yield pa.record_batch([ids.cast(pa.int64()), *(pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.int64(), pa.string()), strict=True))], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])

    return run


def repeated_spans(docs: DataFrame, width: int = 200) -> DataFrame:
    """Runs ``key, lo, hi`` of bytes covered by a window that also starts elsewhere (runs may overlap)."""
    texts = docs.select(row_key().alias("key"), F.coalesce("text", F.lit("")).cast("binary").alias("data"))
    first = texts.where(F.length("data") >= width)
    anchors = first.mapInArrow(freeing(_anchors(width)), ROW)
    rows = written(_digit_pass(anchors), "suffix-pass1")
    blocks = _digit_pass(texts.join(_listed(rows), "key").mapInArrow(freeing(_narrowed(width, BLOCK)), ROW))
    single = _digit_pass(texts.join(_listed(blocks), "key").mapInArrow(freeing(_narrowed(width, 1)), ROW))
    done = [x.where("n > 1").select("key", "lo", (F.col("hi") + width).alias("hi")) for x in (rows, blocks, single)]
    return done[0].unionByName(done[1]).unionByName(done[2])


def remove_repeats(docs: DataFrame, width: int = 200) -> DataFrame:
    """Per document: bytes, removed bytes, maximal removed runs and the SHA-256 of what stays."""
    spans = repeated_spans(docs, width).groupBy("key").agg(F.collect_list(F.struct("lo", "hi")).alias("spans"))
    texts = docs.select("doc_id", row_key().alias("key"), F.coalesce("text", F.lit("")).cast("binary").alias("data"))
    joined = texts.join(spans, "key", "left").select("doc_id", "data", "spans")
    return joined.mapInArrow(freeing(_cleaned(width)), "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")
