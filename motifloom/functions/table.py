"""SQL surface: a table function over an ordered partition, and an aggregate for one pattern."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import AnalyzeArgument, AnalyzeResult, OrderingColumn, PartitioningColumn
from pyspark.sql.types import IntegerType, LongType, StringType, StructType

from motifloom.operators import kernel
from motifloom.operators.errors import ErrorModel
from motifloom.operators.mining import MAX_CANDIDATES, text_of


class MinePatterns:
    """``SELECT * FROM mine_patterns(TABLE(seq), 'insertion', 1, 3, 5, 10)``: seq has seq_id, pos, item; arguments are error kind,
    tolerance, least length, k, least frequency. Each seq_id is mined for itself."""

    @staticmethod
    def analyze(seq: AnalyzeArgument, *rest: AnalyzeArgument) -> AnalyzeResult:
        schema = StructType().add("seq_id", StringType()).add("rank", IntegerType()).add("pattern", StringType()).add("pattern_len", IntegerType()).add("ft_freq", LongType())
        return AnalyzeResult(schema=schema, partitionBy=[PartitioningColumn("seq_id")], orderBy=[OrderingColumn("pos")])

    def __init__(self):
        self.items, self.setting, self.seq_id = [], None, None

    def eval(self, row, kind, tolerance, min_len, k, min_freq):
        self.items.append(row["item"])
        self.seq_id, self.setting = row["seq_id"], (kind, tolerance, min_len, k, min_freq)

    def terminate(self):
        if self.setting:
            kind, tolerance, min_len, k, min_freq = self.setting
            best, _, _ = kernel.search(kernel.Local(self.items, ErrorModel(kind, tolerance)), "auto", min_len, k, min_freq, None, MAX_CANDIDATES, {})
            for i, (p, f) in enumerate(best):
                yield str(self.seq_id), i + 1, text_of(p), len(p), f


def register(spark: SparkSession) -> None:
    spark.udtf.register("mine_patterns", F.udtf(MinePatterns))


def frequency_of(pattern: str, model: ErrorModel):
    """Grouped aggregate over (pos, item): fault-tolerant frequency of one pattern of one-character items."""

    @F.pandas_udf("long")
    def aggregate(pos: pd.Series, item: pd.Series) -> int:
        items = item.iloc[pos.argsort(kind="stable")].tolist()
        return (kernel.Local(items, model, ()).state(tuple(pattern))[1]).bit_count()

    return aggregate
