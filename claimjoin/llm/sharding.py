"""Shards of near-equal bytes by histogram sort.

The order is that of a text hash, so equal texts stand together. Candidate key
boundaries (probes) are counted exactly over all partitions: each pass adds up the
bytes at or below every probe, narrows the interval of each splitter and probes
inside it again, until all splitters are within ``tolerance`` of their byte targets.
Only then do rows move, once, straight into bins that are ranges of the order.

A group of equal texts never straddles two shards unless it is larger than the room
of any one: groups over the tolerance (at most shards / tolerance of them) are
placed whole, largest first, into the shard with most room, and the splitters of
the rest fill what is left. A group beyond that is cut by a hash of its ids, by the
same histogram passes. Nothing grows with the corpus on the driver but one count
for each ``bin_rows`` rows.

A null text has size 1 and the checksum of an empty one. Repeated rows take a slot
each. An empty table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import doc_key, freeing, written

PROBES = 64
LEAST, MOST = -(1 << 63), (1 << 63) - 1


@dataclass
class Segment:
    """Part of an order lane that goes to one shard: keys in ``(low, high]``."""

    lane: int
    low: int
    high: int
    shard: int


def _lanes(hashes: np.ndarray, keys: np.ndarray, placed: np.ndarray, cut: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Lane and order key of each row: lane 0 by text hash, a lane by id hash for every
    large group (placed whole: negative lanes; cut: positive ones)."""
    lane, order = np.zeros(len(hashes), np.int64), hashes.copy()
    for groups, sign in ((placed, -1), (cut, 1)):
        if len(groups):
            at = np.minimum(np.searchsorted(groups, hashes), len(groups) - 1)
            own = groups[at] == hashes
            lane[own] = sign * (at[own] + 1)
            order[own] = keys[own]
    return lane, order


def _counted(placed: np.ndarray, cut: np.ndarray, probes: dict[int, np.ndarray]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = {lane: np.zeros(len(p) + 1, np.int64) for lane, p in probes.items()}
        for batch in batches:
            h, k, size = (batch.column(i).to_numpy(zero_copy_only=False) for i in range(3))
            lane, order = _lanes(h, k, placed, cut)
            for x, p in probes.items():
                own = lane == x
                total[x] += np.bincount(np.searchsorted(p, order[own], "left"), size[own], len(p) + 1).astype(np.int64)
        for x, t in total.items():
            yield pa.record_batch([pa.array(np.full(len(t), x)), pa.array(np.arange(len(t))), pa.array(t)], names=["lane", "probe", "bytes"])

    return run


def split_points(rows: DataFrame, targets: dict[int, list[float]], placed: np.ndarray, cut: np.ndarray, allowed: float) -> dict[int, list[int]]:
    """Key boundaries whose bytes at or below them are within ``allowed`` of the targets.

    ``rows``: ``h, k, size``. One pass over the rows for each refinement.
    """
    state = {(lane, n): [LEAST - 1, 0.0, MOST, None, MOST] for lane, ts in targets.items() for n, _ in enumerate(ts)}
    done: dict[tuple[int, int], int] = {}
    while len(done) < len(state):
        probes: dict[int, set[int]] = {}
        for at, (low, _, high, _, _) in state.items():
            if at not in done:
                step = max(1, (high - low) // PROBES)
                probes.setdefault(at[0], set()).update(range(low + step, high, step))
                probes[at[0]].add(high)
        sorted_probes = {lane: np.array(sorted(p), np.int64) for lane, p in probes.items()}
        found = rows.mapInArrow(freeing(_counted(placed, cut, sorted_probes)), "lane long, probe long, bytes long").groupBy("lane", "probe").agg(F.sum("bytes").alias("bytes")).collect()  # one row a probe
        for lane, p in sorted_probes.items():
            counts = np.zeros(len(p) + 1)
            for r in found:
                if r.lane == lane:
                    counts[r.probe] = r.bytes
            below = np.cumsum(counts)[:-1]
            for n, target in enumerate(targets[lane]):
                if (lane, n) in done:
                    continue
                low, low_bytes, high, high_bytes, _ = state[lane, n]
                best = int(np.argmin(np.abs(below - target)))
                after = int(np.searchsorted(below, target))
                if after < len(p) and int(p[after]) <= high:
                    high, high_bytes = int(p[after]), float(below[after])
                if after > 0 and int(p[after - 1]) >= low:
                    low, low_bytes = int(p[after - 1]), float(below[after - 1])
                state[lane, n] = [low, low_bytes, high, high_bytes, int(p[best])]
                if abs(below[best] - target) <= allowed:
                    done[lane, n] = int(p[best])
                elif high - low <= 1:
                    done[lane, n] = high if abs((high_bytes or 0) - target) < abs(low_bytes - target) or low < LEAST else low
    return {lane: [done[lane, n] for n in range(len(ts))] for lane, ts in targets.items()}


def _assigned(placed: np.ndarray, cut: np.ndarray, segments: list[Segment], subs: list[int]):
    """Shard, bin (in order) and order key of each row."""
    by_lane: dict[int, list[int]] = {}
    for i, s in enumerate(segments):
        by_lane.setdefault(s.lane, []).append(i)
    first_bin = np.r_[0, np.cumsum(subs)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            h, k = (batch.column(i).to_numpy(zero_copy_only=False) for i in (1, 2))
            lane, order = _lanes(h, k, placed, cut)
            shard, bins = np.zeros(len(h), np.int32), np.zeros(len(h), np.int64)
            for x in np.unique(lane).tolist():
                own, mine = np.flatnonzero(lane == x), by_lane[x]
                at = np.searchsorted(np.array([segments[i].high for i in mine], np.int64), order[own], "left")
                at = np.minimum(at, len(mine) - 1)
                for n, i in enumerate(mine):
                    here = own[at == n]
                    s = segments[i]
                    share = (order[here].astype(np.float64) - float(s.low)) / max(1.0, float(s.high) - float(s.low))
                    shard[here] = s.shard
                    bins[here] = first_bin[i] + np.clip((share * subs[i]).astype(np.int64), 0, subs[i] - 1)
            yield pa.record_batch([*batch.columns, pa.array(shard), pa.array(bins), pa.array(order)], names=[*batch.schema.names, "shard", "bin", "order"])

    return run


def histogram_shards(docs: DataFrame, n_shards: int = 16, tolerance: float = 0.002, bin_rows: int = 250_000, keep: tuple[str, ...] = ()) -> DataFrame:
    """``doc_id, size, text_crc32, shard, slot`` of every row, and the columns in ``keep``."""
    text = F.coalesce("text", F.lit(""))
    rows = docs.select(F.col("doc_id"), F.xxhash64(text).alias("h"), F.xxhash64(doc_key()).alias("k"), (F.octet_length(text) + 1).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"), *keep)
    slim = written(rows.select("h", "k", "size"), "shard-keys") if not keep else rows.select("h", "k", "size")
    groups = slim.groupBy("h").agg(F.sum("size").alias("bytes"))
    total, n_rows = slim.agg(F.coalesce(F.sum("size"), F.lit(0)), F.count("*")).first()
    out_type = T.StructType([f for f in rows.schema.fields] + [T.StructField("shard", T.IntegerType()), T.StructField("bin", T.LongType()), T.StructField("order", T.LongType())])
    even = total / n_shards
    # at most n_shards / tolerance groups can be that large
    large = sorted(((r.bytes, r.h) for r in groups.where(F.col("bytes") > tolerance * even).collect()), reverse=True)
    room = [even] * n_shards
    whole: dict[int, int] = {}
    over: dict[int, list[tuple[int, float]]] = {}
    for size, h in large:
        best = max(range(n_shards), key=lambda s: room[s])
        if size <= room[best] * (1 + tolerance):
            whole[h] = best
            room[best] -= size
            continue
        parts, left = [], float(size)
        while left > tolerance * even:
            best = max(range(n_shards), key=lambda s: room[s])
            take = min(left, room[best]) if room[best] > 0 else left
            parts.append((best, take))
            room[best] -= take
            left -= take
        over[h] = parts
    placed, cut = np.array(sorted(whole), np.int64), np.array(sorted(over), np.int64)
    targets: dict[int, list[float]] = {0: list(np.cumsum([max(0.0, r) for r in room])[:-1])}
    for n, h in enumerate(cut.tolist()):
        targets[n + 1] = list(np.cumsum([take for _, take in over[h]])[:-1])
    points = split_points(slim, {k: v for k, v in targets.items() if v}, placed, cut, tolerance * even) if total else {}
    segments, weights = [], []

    def add(lane: int, shards: list[int], sizes: list[float]) -> None:
        ends = [*points.get(lane, [MOST] * (len(shards) - 1)), MOST]
        low = LEAST
        for shard, size, high in zip(shards, sizes, ends, strict=True):
            segments.append(Segment(lane, low, high, shard))
            weights.append(size)
            low = high

    add(0, list(range(n_shards)), room)
    sizes = {h: size for size, h in large}
    for n, h in enumerate(placed.tolist()):
        add(-(n + 1), [whole[h]], [sizes[h]])
    for n, h in enumerate(cut.tolist()):
        add(n + 1, [s for s, _ in over[h]], [t for _, t in over[h]])
    subs = [1 + int(n_rows * max(0.0, w) / max(1, total) / bin_rows) for w in weights]
    dealt = rows.mapInArrow(freeing(_assigned(placed, cut, segments, subs)), out_type)
    # one row a bin: how many rows stand before it in its shard
    light = dealt.groupBy("shard", "bin").agg(F.count("*").alias("n"))
    before = light.withColumn("before", F.sum("n").over(Window.partitionBy("shard").orderBy("bin").rowsBetween(Window.unboundedPreceding, -1))).select("bin", F.coalesce("before", F.lit(0)).alias("before"))
    ranked = dealt.withColumn("_rank", F.row_number().over(Window.partitionBy("bin").orderBy("order", "k", "text_crc32")))
    return ranked.join(F.broadcast(before), "bin").select("doc_id", "size", "text_crc32", "shard", (F.col("before") + F.col("_rank") - 1).cast("long").alias("slot"), *keep)


def shard_table(docs: DataFrame) -> DataFrame:
    """The registered query's columns, under the law of near-equal bytes."""
    done = histogram_shards(docs)
    return done.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def balance(shards: DataFrame) -> DataFrame:
    """Rows and bytes of every shard, and its bytes against the mean."""
    by = shards.groupBy("shard").agg(F.count("*").alias("rows"), F.sum("size").alias("bytes"))
    return by.withColumn("to_mean", F.col("bytes") / F.avg("bytes").over(Window.partitionBy(F.lit(1))))
