"""Best-fit packing of token pieces by hierarchical residual merging.

Every text is tokenised once; only its token count and checksums travel. Each
partition packs its pieces best-fit-decreasing. A bin that is nearly full leaves
with its number; an underfull bin becomes an item of its fill and goes, with the
underfull bins of ``fan_in - 1`` other partitions, into the next round. The last
round is one partition, of residual bins only.

Texts: null counts as empty, and an empty text is the single end token. A text of
any length is cut into pieces of ``capacity`` tokens. Repeated rows are packed
each on their own (pieces of one ``doc_id`` then share numbers). An empty table
gives an empty result; further columns are ignored.
"""

from __future__ import annotations

import itertools
import re
import zlib
from collections import defaultdict
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import freeing, written

#: Entries of one of the two generations of a process's cache, some 28 MB each on check_l.
CACHE_ENTRIES = 3 << 16
#: Texts with these go through the tokenizer whole: marker strings, characters
#: that Python and the tokenizer separate differently, and context-cased letters.
_WHOLE = ("<|", "\x1c", "\x1d", "\x1e", "\x1f", "Σ", "İ")
#: Pieces without these characters are split here as the pre-tokenizer splits them; all others go to it whole.
_OTHER = re.compile("[^\0-\x7f\u00c0-\u024f]")
_ENCODERS: dict[str, "Encoder"] = {}
_RUNS = r"|'(?:[sStTmMdD]|[rR][eE]|[vV][eE]|[lL][lL])|[0-9]|[\0-\x08\x0e-\x1b!-/:-@\[-`{-\x7f×÷]+"
#: The parts of a text in lower case that has none of the other characters (lower case may leave their range).
_PARTS = re.compile(r"[^\0-@\[-`{-\x7f×÷]+" + _RUNS)
#: The parts of any text, where a white-space separated piece with one of the other characters stays whole.
_MIXED = re.compile(r"(?<!\S)[^\s\x80-\xbf\u0250-\U0010ffff]*[^\s\0-\x7f\u00c0-\u024f]\S*|[A-Za-z\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u024f]+" + _RUNS)


def _byte_letters() -> dict[int, str]:
    """The printable letter that byte-level vocabularies use for each byte."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in plain]
    return {b: chr(b) for b in plain} | {b: chr(256 + n) for n, b in enumerate(rest)}


_LETTERS = _byte_letters()


def _names(text: str) -> list[str] | None:
    """The parts whose ids in order are the text's; none if only the whole text has its ids."""
    if any(map(text.__contains__, _WHOLE)):
        return None
    return _MIXED.findall(text) if not text.isascii() and _OTHER.search(text) else _PARTS.findall(text.lower())


class Encoder:
    """Exact ids of a word-level tokenizer with a cache of words, digits and runs of marks.

    The vocabulary drops white space and no pattern of its pre-tokenizer spans it, so
    the ids of a text are those of its parts in order. Merging a word's letters is the
    dear step. A full cache becomes the older generation, from which what is met again
    is taken back, so frequent words are never lost.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer, pre_tokenizers

        self.tokenizer = Tokenizer.from_file(path)
        self.merger = Tokenizer.from_file(path)
        self.merger.normalizer = None
        self.merger.pre_tokenizer = pre_tokenizers.Split(" ", "removed")
        suffix = self.merger.model.end_of_word_suffix
        self.ends = np.zeros(self.merger.get_vocab_size(), bool)
        self.ends[[n for token, n in self.merger.get_vocab().items() if token.endswith(suffix)]] = True
        self.cache: dict[str, bytes] = {}
        self.older: dict[str, bytes] = {}

    def _ids(self, texts: list[str]) -> list[bytes]:
        return [np.asarray(e.ids, "<u4").tobytes() for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def _merged(self, parts: list[str]) -> list[bytes]:
        """Ids of parts in one call: the last id of each, and no other, is one that ends a word."""
        spelt = [p if p.isascii() and p.isprintable() else "".join(map(_LETTERS.__getitem__, p.encode())) for p in parts]
        ids = np.asarray(self.merger.encode_batch_fast([" ".join(spelt)], add_special_tokens=False)[0].ids, "<u4")
        cuts = [0, *(4 * np.flatnonzero(self.ends[ids]) + 4).tolist()]
        raw = ids.tobytes()
        return [raw[a:b] for a, b in itertools.pairwise(cuts)]

    def _learn(self, names: set[str]) -> None:
        cache, older, plain, other = self.cache, self.older, [], []
        for name in names:
            found = older.get(name)
            if found is not None:
                cache[name] = found
            elif not name.isascii() and _OTHER.search(name):
                other.append(name)
            else:
                plain.append(name)
        cache.update(zip(plain, self._merged([p.lower() for p in plain]), strict=True))
        cache.update(zip(other, self._ids(other), strict=True))

    def batch(self, texts: list[str]) -> list[bytes]:
        """Little-endian 32-bit ids of each text."""
        split = [_names(t) for t in texts]
        if len(self.cache) > CACHE_ENTRIES:
            self.older, self.cache = self.cache, {}
        cache = self.cache
        self._learn(set().union(*filter(None, split)).difference(cache))
        whole = iter(self._ids([t for t, s in zip(texts, split, strict=True) if s is None]))
        return [next(whole) if s is None else b"".join(map(cache.__getitem__, s)) for s in split]


def _pieces(find_path: Callable[[], str], capacity: int, end_id: int):
    end = np.asarray([end_id], "<u4").tobytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        path = find_path()
        enc = _ENCODERS.get(path) or _ENCODERS.setdefault(path, Encoder(path))
        for batch in batches:
            ids, texts = batch.column(0).to_pylist(), batch.column(1)
            out: list[tuple] = []
            for i in range(0, len(ids), 256):
                for doc, tokens in zip(ids[i : i + 256], enc.batch([t or "" for t in texts[i : i + 256].to_pylist()]), strict=True):
                    tokens += end
                    for k, a in enumerate(range(0, len(tokens), 4 * capacity)):
                        part = tokens[a : a + 4 * capacity]
                        out.append((doc, k, a // 4, len(part) // 4, zlib.crc32(part)))
            cols = list(zip(*out, strict=True)) or [()] * 5
            yield pa.record_batch([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()), strict=True)], names=["doc_id", "piece", "start", "length", "ids_crc32"])

    return run


def token_pieces(docs: DataFrame, find_path: Callable[[], str], capacity: int = 4096, end_id: int = 1) -> DataFrame:
    """Pieces ``doc_id, piece, start, length, ids_crc32`` of all texts.

    ``find_path`` gives the vocabulary file's place on the machine that runs it.
    """
    rows = docs.select(F.col("doc_id").cast("long"), F.coalesce("text", F.lit("")).alias("text"))
    return rows.mapInArrow(freeing(_pieces(find_path, capacity, end_id)), "doc_id long, piece int, start long, length long, ids_crc32 long")


def best_fit_decreasing(lengths: np.ndarray, capacity: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Bin and offset of each item, and each bin's fill.

    Open bins are kept by residual; the set of residuals in use is a bit mask, so the
    tightest bin that fits is one shift away.
    """
    bins, offsets = np.zeros(len(lengths), np.int64), np.zeros(len(lengths), np.int64)
    fills: list[int] = []
    by_room: dict[int, list[int]] = defaultdict(list)
    mask = 0
    for i in np.argsort(-lengths, kind="stable"):
        size = int(lengths[i])
        fits = mask >> size
        if fits:
            room = size + (fits & -fits).bit_length() - 1
            b = by_room[room].pop()
            if not by_room[room]:
                mask ^= 1 << room
        else:
            room, b = capacity, len(fills)
            fills.append(0)
        bins[i], offsets[i] = b, fills[b]
        fills[b] += size
        left = room - size
        if left:
            if not by_room[left]:
                mask |= 1 << left
            by_room[left].append(b)
    return bins, offsets, np.asarray(fills, np.int64)


def _round(capacity: int, level: int, block: int):
    """Pack one partition's items, ``block`` at a time in the order of their ids."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from pyspark import TaskContext

        at = TaskContext.get().partitionId()
        held: list[pd.DataFrame] = []
        made = 0

        def pack() -> pd.DataFrame:
            nonlocal made
            items = pd.concat(held).sort_values("item", kind="stable", ignore_index=True)
            held.clear()
            bins, offsets, fills = best_fit_decreasing(items["fill"].to_numpy(), capacity)
            number = (level << 56) + (at << 32) + made + bins
            made += len(fills)
            return items.assign(bin=number, at=offsets, bin_fill=fills[bins])

        for frame in frames:
            held.append(frame)
            if sum(map(len, held)) >= block:
                yield pack()
        if held:
            yield pack()

    return run


def pack(pieces: DataFrame, capacity: int = 4096, nearly_full: float = 0.995, fan_in: int = 8, part_items: int = 1 << 16, block: int = 1 << 20) -> DataFrame:
    """Add ``sequence_id`` and ``offset`` to pieces that have ``length`` (1 to ``capacity``).

    A partition of the first round gets about ``part_items`` pieces; ``block`` bounds
    what one task holds at once.
    """
    base = written(pieces.withColumn("_item", F.monotonically_increasing_id()), "pack-pieces")
    schema = "item long, fill long, bin long, at long, bin_fill long"
    full = F.col("bin_fill") >= int(nearly_full * capacity)
    items = base.where(F.col("length") < capacity).select(F.col("_item").alias("item"), F.col("length").alias("fill"))
    parts = max(1, -(-items.count() // part_items))
    placed, level = None, 1
    while True:
        now = written(items.repartition(parts, F.xxhash64("item")).mapInPandas(freeing(_round(capacity, level, block)), schema), "pack-round")
        move = now.select("item", "bin", "at")
        if placed is None:
            placed = move
        else:
            up = move.select(F.col("item").alias("bin"), F.col("bin").alias("up_bin"), F.col("at").alias("up_at"))
            placed = placed.join(up, "bin", "left").select("item", F.coalesce("up_bin", "bin").alias("bin"), (F.col("at") + F.coalesce("up_at", F.lit(0))).alias("at"))
        if parts == 1:
            break
        items = now.where(~full).groupBy(F.col("bin").alias("item")).agg(F.max("bin_fill").alias("fill"))
        parts, level = -(-parts // fan_in), level + 1
    placed = placed.select(F.col("item").alias("_item"), "bin", "at")
    return (
        base.join(placed, "_item", "left")
        .withColumn("sequence_id", F.coalesce("bin", F.col("_item")))
        .withColumn("offset", F.coalesce("at", F.lit(0)).cast("long"))
        .drop("_item", "bin", "at")
    )


def lower_bound(pieces: DataFrame, capacity: int = 4096) -> DataFrame:
    """The least number of sequences that any packing needs: tokens over capacity, rounded up."""
    return pieces.agg(F.ceil(F.sum("length") / capacity).alias("least_sequences"))


def fill_report(packed: DataFrame, capacity: int = 4096) -> DataFrame:
    """Sequences, least possible sequences and mean fill of a packing."""
    by = packed.groupBy("sequence_id").agg(F.sum("length").alias("fill"))
    return by.agg(F.count("*").alias("sequences"), F.ceil(F.sum("fill") / capacity).alias("least"), (F.sum("fill") / (F.count("*") * capacity)).alias("mean_fill"))
