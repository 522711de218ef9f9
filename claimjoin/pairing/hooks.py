"""Merge hooks: how a foreign and a primary event become one, or do not."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


class Hook:
    """Works on a frame of foreign columns and a struct ``primary``; may add ``_skip``."""

    def apply(self, pairs: DataFrame) -> DataFrame:
        raise NotImplementedError

    def mark(self, rows: DataFrame) -> DataFrame | None:
        """The hook on rows of which only some have a primary (``_found``), as columns of the
        same plan; None if it needs the pairs alone."""
        return None


@dataclass
class Combine(Hook):
    """Default: the primary event stays nested, or its columns get a prefix."""

    prefix: str | None = None

    def apply(self, pairs: DataFrame) -> DataFrame:
        if self.prefix is None:
            return pairs
        fields = pairs.schema["primary"].dataType.fieldNames()
        return pairs.select("*", *[F.col(f"primary.{f}").alias(self.prefix + f) for f in fields]).drop("primary")

    def mark(self, rows: DataFrame) -> DataFrame | None:
        return self.apply(rows)


@dataclass
class Filter(Hook):
    """Keep pairs for which the condition is true; others are never output."""

    condition: Column

    def apply(self, pairs: DataFrame) -> DataFrame:
        return pairs.where(self.condition)

    def mark(self, rows: DataFrame) -> DataFrame | None:
        return rows.where(~F.col("_found") | self.condition)


@dataclass
class SkipIf(Hook):
    """Force a pair to be skipped: neither joined, nor claimed, nor retried."""

    condition: Column

    def apply(self, pairs: DataFrame) -> DataFrame:
        before = F.col("_skip") if "_skip" in pairs.columns else F.lit(False)
        return pairs.withColumn("_skip", before | F.coalesce(self.condition, F.lit(False)))

    def mark(self, rows: DataFrame) -> DataFrame | None:
        before = F.col("_skip") if "_skip" in rows.columns else F.lit(False)
        return rows.withColumn("_skip", before | (F.col("_found") & F.coalesce(self.condition, F.lit(False))))


@dataclass
class Chain(Hook):
    hooks: list[Hook]

    def apply(self, pairs: DataFrame) -> DataFrame:
        for hook in self.hooks:
            pairs = hook.apply(pairs)
        return pairs

    def mark(self, rows: DataFrame) -> DataFrame | None:
        marked: DataFrame | None = rows
        for hook in self.hooks:
            marked = None if marked is None else hook.mark(marked)
        return marked


@dataclass
class PandasHook(Hook):
    """Business code in Python over Arrow batches."""

    fn: Callable[[pd.DataFrame], pd.DataFrame]
    schema: str

    def apply(self, pairs: DataFrame) -> DataFrame:
        fn = self.fn

        def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            yield from map(fn, frames)

        return pairs.mapInPandas(run, self.schema)
