"""Word-shingle Jaccard join by chosen paths.

Documents become sets of hashed ``SHINGLE``-word shingles; equal sets are one *set*
with a count of copies. Sets meet in buckets of sampled shared tokens, level by level:

* Level 1: every set samples about ``rate`` tokens by a hash that all sets share, so
  two similar sets sample mostly the same ones (this is all runs of the join at once:
  the rate is the number of repeated runs that the target ``recall`` asks for). A
  bucket of at most ``bucket`` sets is compared by brute force. A larger one is split:
* Level 2: sets that met mostly in large buckets (more than ``SPLIT[0]`` of their
  sample) sample afresh and more densely among themselves, so that what they share
  besides a common passage puts them into small buckets.
* Level 3: sets that still meet mostly in large buckets (near copies of one text, or
  of one template) meet by paths of two sampled tokens. A large bucket here is first
  compared with its least member, one comparison each, which makes a large group of
  near copies one component; a bucket that is not within one component after that
  is compared in pairs of blocks. So no bucket is ever truncated.

A pair whose common large-bucket tokens are too few to send it to the next level
shares enough others on this one; the rates make the chance of missing it on each
level less than ``1 - recall`` (worst over sizes and over the share of such tokens).

Buckets are compared by a one-permutation sketch, which lets a pair at the threshold
pass with four standard errors, and only a spanning star of the plausible pairs
leaves a task. The components of these loose edges hold every link; inside each, all
exact intersections are counted block by block, which gives each set's number of
links and an exact spanning star. Classes are the components of these.

A row is known by its id and a hash of its text, so repeated ids with other texts
stay apart. Null or empty texts have no shingle and no link. A text of fewer than
``SHINGLE`` words is one shingle of all its words. Repeated rows are copies of each
other. An empty table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import as_binary, chunks, doc_key, freeing, text_hash, written
from .rolling import Spans, mix

SHINGLE = 5
BINS = 64
#: Share of a set's sample in large buckets beyond which it goes to level 2, and to level 3.
SPLIT = (0.25, 0.5)
#: Shingles in at most so many sets of a block are counted pair by pair, others as matrix columns.
SPARSE = 16
#: Sets and text bytes of a block of the exact count.
BLOCK_SETS, BLOCK_BYTES = 2048, 16 << 20
#: Pairs compared at once.
PAIRS = 1 << 18
_SALT = np.uint64(0x9E3779B97F4A7C15)
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True


def shingle_sets(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingle hashes of each text, concatenated, and where each text's begin."""
    n = len(offsets) - 1
    if not len(data):
        return np.zeros(0, np.uint64), np.zeros(n + 1, np.int64)
    gap = _SPACE[data]
    edge = np.zeros(len(data) + 1, bool)
    edge[offsets[:-1]] = True  # no word spans two texts
    first = np.flatnonzero(~gap & (np.r_[True, gap[:-1]] | edge[:-1]))
    stop = np.r_[gap, True] | edge
    stops = np.flatnonzero(stop)
    last = stops[np.searchsorted(stops, first, "right")] if len(first) else first
    words = mix(Spans(data).spans(first, last) + (last - first).astype(np.uint64))
    doc = np.searchsorted(offsets, first, "right") - 1
    count = np.bincount(doc, minlength=n)
    begin = np.cumsum(count) - count
    place = np.arange(len(words)) - begin[doc]
    total = count[doc]
    value = np.zeros(len(words), np.uint64)
    for k in range(SHINGLE):
        at = np.minimum(np.arange(len(words)) + k, max(0, len(words) - 1))
        inside = place + k < total
        value = np.where(inside, mix(value + _SALT * words[at]), value)
    keep = place <= np.maximum(total - SHINGLE, 0)
    value, doc = value[keep], doc[keep]
    order = np.lexsort((value, doc))
    value, doc = value[order], doc[order]
    new = np.r_[np.ones(min(1, len(doc)), bool), (value[1:] != value[:-1]) | (doc[1:] != doc[:-1])]
    value, doc = value[new], doc[new]
    return value, np.r_[0, np.cumsum(np.bincount(doc, minlength=n))]


def sample_rates(similarity: float, recall: float) -> tuple[float, float, int]:
    """Expected sampled tokens of a set on levels 1 and 2, and the paths of level 3.

    A pair at the threshold shares ``similarity`` of the larger set's sample at least,
    of which a share ``s`` may lie in large buckets; it is lost on a level only if
    none of the rest is sampled and its sets still stay there. The factors hold the
    worst ``s`` (found by adding up the binomial) to the given recall.
    """
    need = -math.log(1 - recall)
    # samples differ by the sizes too: at worst they share similarity of 2 - similarity, in both tokens of a path
    both = (similarity / (2 - similarity)) ** 2
    return need / (0.575 * similarity), need / (0.24 * similarity), math.ceil(1.15 * need / -math.log(1 - both))


def _grouped(doc: np.ndarray, n: int, values: np.ndarray) -> pa.Array:
    at = np.r_[0, np.cumsum(np.bincount(doc, minlength=n))].astype(np.int32)
    return pa.ListArray.from_arrays(at, pa.array(values))


def _sets(rates: tuple[float, float]):
    """Signature, size, sketch and sampled tokens of two levels of each text's set."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, offsets = as_binary(batch.column(3))
            for i, j in chunks(offsets):
                value, at = shingle_sets(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i])
                n, size = j - i, np.diff(at)
                doc = np.repeat(np.arange(n), size)
                sums = [np.r_[np.uint64(0), np.cumsum(mix(value + np.uint64(s)))] for s in (1, 2)]
                sig = [(s[at[1:]] - s[at[:-1]]).view(np.int64) for s in sums]
                sketch = np.zeros(n * BINS, np.uint64)
                mixed = mix(value ^ _SALT)
                cell = doc * BINS + (mixed & np.uint64(BINS - 1)).astype(np.int64)
                order = np.lexsort((mixed, cell))
                first = order[np.r_[np.ones(min(1, len(order)), bool), np.diff(cell[order]) != 0]]
                sketch[cell[first]] = (mixed[first] >> np.uint64(20)) % np.uint64(255) + np.uint64(1)
                bytes_ = sketch.astype(np.uint8).reshape(n, BINS)
                levels = []
                for level, rate in enumerate(rates):
                    limit = (np.minimum(rate / np.maximum(size, 1), 1.0) * float(1 << 52)).astype(np.uint64)[doc]
                    h = mix(value ^ mix(np.array([1 + level], np.uint64) * _SALT))
                    hit = np.flatnonzero((h >> np.uint64(12)) < limit)
                    levels.append(_grouped(doc[hit], n, h[hit].view(np.int64)))
                yield pa.record_batch(
                    [*(batch.column(c).slice(i, n) for c in range(3)), pa.array(sig[0]), pa.array(sig[1]), pa.array(size.astype(np.int32)), pa.array([x.tobytes() for x in bytes_], pa.binary()), *levels],
                    names=["key", "th", "doc_id", "sig1", "sig2", "size", "sketch", "c1", "c2"],
                )

    return run


SET_ROW = "key long, th long, doc_id long, sig1 long, sig2 long, size int, sketch binary, c1 array<long>, c2 array<long>"


def merge_labels(labels: np.ndarray, x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """``labels`` (each element's root, a root its own) after joining the pairs ``x, y``."""
    while True:
        a, b = labels[x], labels[y]
        apart = a != b
        if not apart.any():
            return labels
        x, y = x[apart], y[apart]
        np.minimum.at(labels, np.maximum(a[apart], b[apart]), np.minimum(a[apart], b[apart]))
        while True:
            up = labels[labels]
            if (up == labels).all():
                break
            labels = up


def plausible(sketch: np.ndarray, size: np.ndarray, x: np.ndarray, y: np.ndarray, similarity: float) -> np.ndarray:
    """Which pairs ``x, y`` the sketch cannot tell (at four standard errors) from pairs above the threshold."""
    a, b = sketch[x], sketch[y]
    either = np.maximum(((a | b) > 0).sum(axis=1), 1)
    same = ((a == b) & (a > 0)).sum(axis=1)
    return same / either >= similarity - 4 * np.sqrt(similarity * (1 - similarity) / either)


def _bucket_edges(similarity: float):
    """Loose edges of buckets, whose rows come together in the order of ``bucket, part, side``."""

    def compare(rows: pd.DataFrame) -> pd.DataFrame | None:
        n = len(rows)
        code, part, side = rows["bucket"].to_numpy(), rows["part"].to_numpy(), rows["side"].to_numpy()
        size, ids, root = rows["size"].to_numpy(np.int64), rows["set"].to_numpy(np.int64), rows["root"].to_numpy(np.int64)
        sketch = np.frombuffer(b"".join(rows["sketch"]), np.uint8).reshape(n, BINS)
        cut = np.r_[True, (code[1:] != code[:-1]) | (part[1:] != part[:-1])]
        start = np.flatnonzero(cut)
        group = np.cumsum(cut) - 1
        end = np.r_[start[1:], n][group]
        # a row's partners are those after it, or of the other block all
        other = np.r_[start[1:], n] - np.bincount(group, side > 0, len(start)).astype(np.int64)
        first = np.where(side == 0, np.arange(n) + 1, other[group])
        many = np.where(side > 0, 0, end - first)
        names, label_of = np.unique(ids, return_inverse=True)
        labels = np.arange(len(names))
        _, one, same = np.unique(root, return_index=True, return_inverse=True)
        labels = merge_labels(labels, label_of, label_of[one[same]])
        known = labels.copy()
        total = np.cumsum(many)
        at = 0
        while at < n:
            to = max(at + 1, int(np.searchsorted(total, (total[at - 1] if at else 0) + PAIRS, "right")))
            count = many[at:to]
            x = np.repeat(np.arange(at, to), count)
            y = np.arange(len(x)) - np.repeat(np.cumsum(count) - count, count) + first[x]
            keep = (np.minimum(size[x], size[y]) >= similarity * np.maximum(size[x], size[y]) - 1e-9) & (labels[label_of[x]] != labels[label_of[y]])
            x, y = x[keep], y[keep]
            if len(x):
                ok = plausible(sketch, size, x, y, similarity)
                labels = merge_labels(labels, label_of[x[ok]], label_of[y[ok]])
            at = to
        new = np.flatnonzero(labels != known)
        return pd.DataFrame({"a": names[known[new]], "b": names[labels[new]]}).drop_duplicates() if len(new) else None

    return _whole_groups(compare)


def _whole_groups(compare):
    """``compare`` over frames that are cut between groups of ``bucket, part`` only."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        rest: pd.DataFrame | None = None
        for frame in frames:
            if rest is not None and len(rest):
                frame = pd.concat([rest, frame], ignore_index=True)
            if not len(frame):
                continue
            code, part = frame["bucket"].to_numpy(), frame["part"].to_numpy()
            last = np.flatnonzero(np.r_[True, (code[1:] != code[:-1]) | (part[1:] != part[:-1])])[-1]
            rest = frame.iloc[last:]
            if last and (out := compare(frame.iloc[:last])) is not None:
                yield out
        if rest is not None and len(rest) and (out := compare(rest)) is not None:
            yield out

    return run


def _block_pairs(rows: DataFrame, blocks: str) -> DataFrame:
    """Rows of groups dealt to every pair of their blocks: ``part`` names the pair, ``side``
    is 0 in a block paired with itself, else -1 or 1. ``blocks`` has the group's number of them."""
    own = F.pmod(F.xxhash64("set", F.lit(7)), F.col(blocks).cast("long")).cast("int")
    rows = rows.withColumn("_own", own).withColumn("_other", F.explode(F.sequence(F.lit(0), F.col(blocks) - 1)))
    low, high = F.least("_own", "_other"), F.greatest("_own", "_other")
    side = F.when(F.col("_own") == F.col("_other"), 0).when(F.col("_own") < F.col("_other"), -1).otherwise(1)
    return rows.withColumn("part", low.cast("long") * (1 << 31) + high).withColumn("side", side).drop("_own", "_other")


def _dealt(rows: DataFrame, group: str, columns: list[str]) -> DataFrame:
    return rows.select(F.col(group).alias("bucket"), "part", "side", *columns).repartition("bucket", "part").sortWithinPartitions("bucket", "part", "side", "set")


def _pivot_edges(similarity: float):
    """Plausible ones of the listed pairs ``set, size, sketch`` and ``pivot, p_size, p_sketch``."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            n = len(frame)
            if not n:
                continue
            sketch = np.frombuffer(b"".join([*frame["sketch"], *frame["p_sketch"]]), np.uint8).reshape(2 * n, BINS)
            size = np.r_[frame["size"].to_numpy(np.int64), frame["p_size"].to_numpy(np.int64)]
            x, y = np.arange(n), np.arange(n) + n
            ok = plausible(sketch, size, x, y, similarity) & (np.minimum(size[x], size[y]) >= similarity * np.maximum(size[x], size[y]) - 1e-9)
            if ok.any():
                yield pd.DataFrame({"a": frame["set"].to_numpy()[ok], "b": frame["pivot"].to_numpy()[ok]})

    return run


def _paths(paths: int):
    """Tokens ``set, b`` of paths of two sampled tokens, from the samples ``c2``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = batch.column(1)
            at = np.asarray(lists.offsets).astype(np.int64)
            filled = np.flatnonzero(np.diff(at) > 0)
            if not len(filled):
                continue
            value = lists.values.to_numpy(zero_copy_only=False).view(np.uint64)
            own = batch.column(0).to_numpy(zero_copy_only=False)[filled]
            least = lambda n: np.minimum.reduceat(mix(value ^ mix(np.array([n], np.uint64) * _SALT)), at[filled])
            for p in range(paths):
                b = mix(least(101 + 2 * p) + _SALT * mix(least(102 + 2 * p) + np.uint64(p)))
                yield pa.record_batch([pa.array(own), pa.array(b.view(np.int64))], names=["set", "b"])

    return run


def loose_edges(sets: DataFrame, rows: DataFrame, similarity: float, bucket: int, paths: int, block: int = 1024) -> DataFrame:
    """``node, root``: components of the plausible pairs of all buckets of the three levels."""
    carried = sets.select("set", "size", "sketch")
    edge_row = "a long, b long"

    def met(tokens: DataFrame) -> DataFrame:
        counts = tokens.groupBy("b").agg(F.count("*").alias("members")).where("members > 1")
        return written(tokens.join(counts, "b"), "jaccard-level")

    def compared(level: DataFrame) -> DataFrame:
        small = level.where(F.col("members") <= bucket).select("set", "b").join(carried.hint("merge"), "set")
        dealt = _dealt(small.withColumn("part", F.lit(0)).withColumn("side", F.lit(0)).withColumn("root", F.col("set")), "b", ["set", "size", "sketch", "root"])
        return dealt.mapInPandas(freeing(_bucket_edges(similarity)), edge_row)

    def remaining(level: DataFrame, sampled: DataFrame, share: float) -> DataFrame:
        hot = level.where(F.col("members") > bucket).groupBy("set").agg(F.count("*").alias("_hot"))
        return sampled.join(hot, "set").where(F.col("_hot") > share * F.col("_n")).drop("_hot", "_n")

    first = met(sets.select("set", F.explode("c1").alias("b")))
    found = compared(first)
    dense = remaining(first, sets.select("set", "key", "th", F.size("c1").alias("_n")), SPLIT[0])
    dense = written(rows.select("key", "th", "c2").join(dense.hint("merge"), ["key", "th"]).dropDuplicates(["set"]).select("set", "c2"), "jaccard-dense")
    second = met(dense.select("set", F.explode("c2").alias("b")))
    found = found.unionByName(compared(second))
    hardest = remaining(second, dense.select("set", "c2", F.size("c2").alias("_n")), SPLIT[1])
    third = met(hardest.select("set", "c2").mapInArrow(freeing(_paths(paths)), "set long, b long"))
    found = found.unionByName(compared(third))
    big = third.where(F.col("members") > bucket)
    listed = big.join(big.groupBy("b").agg(F.min("set").alias("pivot")), "b").where("set <> pivot").select("set", "pivot").distinct()
    listed = listed.join(carried, "set").join(sets.select(F.col("set").alias("pivot"), F.col("size").alias("p_size"), F.col("sketch").alias("p_sketch")), "pivot")
    found = found.unionByName(listed.mapInPandas(freeing(_pivot_edges(similarity)), edge_row))
    roots = components(found, "jaccard-first")
    placed = big.join(roots.select(F.col("node").alias("set"), "root"), "set", "left").withColumn("root", F.coalesce("root", "set"))
    mixed = placed.groupBy("b").agg(F.min("root").alias("_x"), F.max("root").alias("_y")).where("_x <> _y").select("b")
    mixed = written(placed.join(mixed, "b").withColumn("_blocks", F.ceil(F.col("members") / block).cast("int")), "jaccard-mixed")
    if mixed.isEmpty():
        return roots
    last = _dealt(_block_pairs(mixed.join(carried, "set"), "_blocks"), "b", ["set", "size", "sketch", "root"]).mapInPandas(freeing(_bucket_edges(similarity)), edge_row)
    return components(last.unionByName(roots.select(F.col("node").alias("a"), F.col("root").alias("b"))), "jaccard-loose")


def components(edges: DataFrame, name: str) -> DataFrame:
    """``node, root``: the least node of each node's component, over edges ``a, b``.

    Alternates two star operations: every node points its larger neighbours, then its
    smaller ones, at the least node it knows. Each step is two aggregations.
    """
    now = written(edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b").distinct(), name)
    while True:
        both = now.unionByName(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).withColumn("m", F.least("a", "m"))
        large = both.join(least, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(low, "a").select(F.when(F.col("b") == F.col("m"), F.col("a")).otherwise(F.col("b")).alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        after = written(small, name)
        # done when every node has one edge and no root has an edge of its own
        state = after.groupBy("a").agg(F.count("*").alias("n")).join(after.select(F.col("b").alias("a"), F.lit(1).alias("is_root")).distinct(), "a", "left").agg(F.max("n"), F.max("is_root")).first()
        now = after
        if (state[0] or 0) <= 1 and not state[1]:
            break
    return now.select(F.col("a").alias("node"), F.col("b").alias("root")).unionByName(now.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())


def common_counts(value: np.ndarray, owner: np.ndarray, row_a: np.ndarray, row_b: np.ndarray, shape: tuple[int, int]) -> np.ndarray:
    """Exact intersections of the sets of two blocks: ``value`` of ``owner``, whose place in the blocks is ``row_a, row_b`` or -1."""
    common = np.zeros(shape, np.float32)
    order = np.argsort(value, kind="stable")
    value, owner = value[order], owner[order]
    new = np.r_[np.ones(min(1, len(value)), bool), value[1:] != value[:-1]]
    start = np.flatnonzero(new)
    sets = np.diff(np.r_[start, len(value)])
    column = np.cumsum(new) - 1
    rare = np.flatnonzero((sets[column] > 1) & (sets[column] <= SPARSE))
    for k in range(0, len(rare), PAIRS // SPARSE):
        e = rare[k : k + PAIRS // SPARSE]
        count = sets[column[e]]
        x = np.repeat(e, count)
        y = np.arange(len(x)) - np.repeat(np.cumsum(count) - count, count) + start[column[x]]
        i, j = row_a[owner[x]], row_b[owner[y]]
        ok = (i >= 0) & (j >= 0)
        np.add.at(common, (i[ok], j[ok]), 1)
    frequent = np.flatnonzero(sets > SPARSE)
    number = np.full(len(sets), -1)
    number[frequent] = np.arange(len(frequent))
    here = np.flatnonzero(number[column] >= 0) if len(frequent) else np.zeros(0, np.int64)
    width = 1024
    for w in range(0, len(frequent), width):
        part = here[(number[column[here]] >= w) & (number[column[here]] < w + width)]
        left, right = np.zeros((shape[0], width), np.float32), np.zeros((shape[1], width), np.float32)
        c, i, j = number[column[part]] - w, row_a[owner[part]], row_b[owner[part]]
        left[i[i >= 0], c[i >= 0]] = 1
        right[j[j >= 0], c[j >= 0]] = 1
        common += left @ right.T
    return common


def _exact(similarity: float):
    """Links by number and a spanning star, of block pairs whose rows come together."""

    def group(rows: pd.DataFrame) -> pd.DataFrame | None:
        side = rows["side"].to_numpy()
        ids, copies = rows["set"].to_numpy(np.int64), rows["copies"].to_numpy(np.int64)
        texts = rows["data"].tolist()
        parts, sizes, i = [], [], 0
        while i < len(texts):  # some texts at a time
            j, most = i, 0
            while j < len(texts) and (j == i or most + len(texts[j]) <= 1 << 20):
                most += len(texts[j])
                j += 1
            v, at = shingle_sets(np.frombuffer(b"".join(texts[i:j]), np.uint8), np.r_[0, np.cumsum([len(x) for x in texts[i:j]])])
            parts.append(v)
            sizes.append(np.diff(at))
            i = j
        value, size = np.concatenate(parts), np.concatenate(sizes).astype(np.int64)
        owner = np.repeat(np.arange(len(ids)), size)
        a, b = np.flatnonzero(side <= 0), np.flatnonzero(side >= 0)
        row_a, row_b = np.full(len(ids), -1), np.full(len(ids), -1)
        row_a[a], row_b[b] = np.arange(len(a)), np.arange(len(b))
        common = common_counts(value, owner, row_a, row_b, (len(a), len(b)))
        linked = np.zeros(common.shape, bool)
        for k in range(0, len(a), 256):
            r = a[k : k + 256]
            union = size[r][:, None] + size[b][None, :] - common[k : k + 256]
            linked[k : k + 256] = (common[k : k + 256] >= similarity * union - 1e-6) & (ids[r][:, None] != ids[b][None, :]) & (size[r][:, None] > 0)
        out: list[pd.DataFrame] = []
        forward = linked @ copies[b]
        out.append(pd.DataFrame({"a": ids[a], "b": ids[a], "links": forward}))
        if not (side == 0).all():
            out.append(pd.DataFrame({"a": ids[b], "b": ids[b], "links": copies[a] @ linked}))
        x, y = _star(linked)
        edges = pd.DataFrame({"a": ids[np.r_[a[x[0]], b[y[0]]]], "b": ids[np.r_[a[x[1]], a[y[1]]]], "links": 0})
        out = [f[f["links"] > 0] for f in out]
        return pd.concat([*out, edges[edges["a"] != edges["b"]]], ignore_index=True)

    def compare(rows: pd.DataFrame) -> pd.DataFrame | None:
        code, part = rows["bucket"].to_numpy(), rows["part"].to_numpy()
        cut = np.flatnonzero(np.r_[True, (code[1:] != code[:-1]) | (part[1:] != part[:-1])])
        ends = np.r_[cut[1:], len(rows)]
        found = [group(rows.iloc[s:t]) for s, t in zip(cut.tolist(), ends.tolist(), strict=True) if t - s > 1]
        return pd.concat(found, ignore_index=True) if found else None

    return _whole_groups(compare)


def _star(linked: np.ndarray) -> tuple[tuple[np.ndarray, np.ndarray], tuple[np.ndarray, np.ndarray]]:
    """For rows and columns that a link matrix joins: their index, and the row that names their component."""
    rows = np.arange(linked.shape[0])
    has_row, has_column = linked.any(axis=1), linked.any(axis=0)
    label = rows.copy()
    while True:
        least = np.full(linked.shape[1], linked.shape[0])
        for k in range(0, len(rows), 256):  # some rows at a time
            np.minimum(least, np.where(linked[k : k + 256], label[k : k + 256, None], linked.shape[0]).min(axis=0), out=least)
        after = label.copy()
        for k in range(0, len(rows), 256):
            after[k : k + 256] = np.minimum(after[k : k + 256], np.where(linked[k : k + 256], least[None, :], linked.shape[0]).min(axis=1, initial=linked.shape[0]))
        if (after == label).all():
            i, j = np.flatnonzero(has_row), np.flatnonzero(has_column)
            return (i, label[i]), (j, least[j])
        label = after


def near_classes(docs: DataFrame, similarity: float = 0.8, recall: float = 0.9999, bucket: int = 128, block: int = BLOCK_SETS) -> DataFrame:
    """One row per document: ``doc_id``, ``class_id`` (least id of its class), ``n_links``
    (other documents at or above the similarity), ``class_size``, ``key`` and ``th`` (the row's
    id and text hash) and ``named`` (whether this row names its class).

    Two classes with the same least id (a repeated id with other texts) keep apart: the
    one with the greater text hash is named by a hash of id and text.
    """
    rate1, rate2, paths = sample_rates(similarity, recall)
    texts = docs.select(doc_key().alias("key"), text_hash().alias("th"), F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).cast("binary").alias("_text"))
    rows = written(texts.mapInArrow(freeing(_sets((rate1, rate2))), SET_ROW), "jaccard-sets")
    members = rows.select("key", "th", "doc_id", "sig1", "sig2", "size")
    sets = rows.where("size > 0").groupBy("sig1", "sig2").agg(F.count("*").alias("copies"), F.min(F.struct("key", "th", "size", "sketch", "c1")).alias("x"))
    sets = written(sets.select(F.monotonically_increasing_id().alias("set"), "sig1", "sig2", "copies", "x.*"), "jaccard-distinct")
    loose = loose_edges(sets, rows, similarity, bucket, paths)
    loose = written(loose.join(sets.select(F.col("set").alias("node"), "copies", "key", "th"), "node"), "jaccard-groups")
    # which documents are members grows with the corpus, so it is never broadcast
    content = texts.select("key", "th", F.col("_text").alias("data")).join(loose.hint("merge"), ["key", "th"]).dropDuplicates(["node"])
    content = written(content.select(F.col("node").alias("set"), "root", "copies", "data"), "jaccard-content")
    blocks = content.groupBy("root").agg(F.greatest(F.ceil(F.count("*") / block), F.ceil(F.sum(F.length("data")) / BLOCK_BYTES)).cast("int").alias("_blocks"))
    dealt = _dealt(_block_pairs(content.join(blocks, "root"), "_blocks"), "root", ["set", "copies", "data"])
    exact = written(dealt.mapInPandas(freeing(_exact(similarity)), "a long, b long, links long"), "jaccard-exact")
    links = exact.where("links > 0").groupBy(F.col("a").alias("set")).agg(F.sum("links").alias("others"))
    classes = components(exact.where("links = 0").select("a", "b"), "jaccard-classes")
    of_set = sets.select("sig1", "sig2", "set", "copies", "key", "th").join(links, "set", "left").join(classes.withColumnRenamed("node", "set"), "set", "left")
    of_set = of_set.select("sig1", "sig2", F.coalesce("root", "set").alias("_class"), (F.coalesce("others", F.lit(0)) + F.col("copies") - 1).alias("n_links"), "copies", F.struct("key", "th").alias("_row"))
    per_class = of_set.groupBy("_class").agg(F.sum("copies").alias("class_size"), F.min("_row").alias("_least"))
    again = Window.partitionBy("_least.key").orderBy("_least.th")
    per_class = per_class.withColumn("class_id", F.when(F.row_number().over(again) == 1, F.col("_least.key")).otherwise(F.xxhash64("_least.key", "_least.th")))
    of_set = of_set.drop("copies", "_row").join(per_class, "_class")
    joined = members.join(of_set, ["sig1", "sig2"], "left")
    filled = F.col("size") > 0
    return joined.select(
        "doc_id",
        F.when(filled, F.col("class_id")).otherwise(F.col("key")).alias("class_id"),
        F.coalesce(F.when(filled, F.col("n_links")), F.lit(0)).cast("long").alias("n_links"),
        F.coalesce(F.when(filled, F.col("class_size")), F.lit(1)).cast("long").alias("class_size"),
        "key",
        "th",
        F.when(filled, F.col("_least") == F.struct("key", "th")).otherwise(F.lit(True)).alias("named"),
    )


def one_of_each(docs: DataFrame, **options: float) -> DataFrame:
    """``docs`` with one document of each class, the one with its least id; of repeated rows, one."""
    keep = near_classes(docs, **options).where("named").select(F.col("key").alias("_key"), F.col("th").alias("_th")).distinct()
    rows = docs.withColumn("_key", doc_key()).withColumn("_th", text_hash())
    return rows.join(keep, ["_key", "_th"], "left_semi").dropDuplicates(["_key", "_th"]).select(*docs.columns)
